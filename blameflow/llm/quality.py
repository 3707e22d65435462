"""Quality scores: histogram gradient-boosted trees over statistics of the whole text."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_remainder

SAMPLE_ROWS = 20_000  #: labelled rows the trees may learn from, those of least hash
THRESHOLD = 0.3
FEATURES = [
    "log_chars", "log_words", "mean_word", "upper", "lower", "digit", "mark", "bang", "bar", "sentence_end", "break_rate",
    "distinct_words", "distinct_lines", "longest_word", "top_word", "non_ascii", "fused_marks", "capital_words",
]
_UPPER, _LOWER, _DIGIT = (bytes(range(*x)) for x in ((65, 91), (97, 123), (48, 58)))
_MARKS = b"#$%&*=<>{}[]^~_/\\+@`"
_HIGH = bytes(range(128, 256))


def statistics(text: str | None) -> list[float]:
    """One row of FEATURES; an empty or null text has zeros."""
    if not text:
        return [0.0] * len(FEATURES)
    raw = text.encode("utf-8", "replace")
    n = len(raw)
    share = lambda drop: (n - len(raw.translate(None, drop))) / n
    words, lines = text.split(), text.split("\n")
    kinds: dict[str, int] = {}
    for w in words:
        kinds[w] = kinds.get(w, 0) + 1
    k = max(1, len(words))
    marks, bang, bar = share(_MARKS), raw.count(b"!") / n, raw.count(b"|") / n
    return [
        np.log1p(n), np.log1p(len(words)), len(text) / k, share(_UPPER), share(_LOWER), share(_DIGIT), marks, bang, bar, (raw.count(b". ") + raw.count(b".\n")) / k, len(lines) / k,
        len(kinds) / k, len(set(lines)) / len(lines), max(map(len, kinds), default=0), max(kinds.values(), default=0) / k, share(_HIGH), sum(c for w, c in kinds.items() if len(w) > 3 and not w[-2].isalnum()) / k, sum(c for w, c in kinds.items() if w.isupper()) / k,
    ]


class BoostedTrees:
    """Binary log-loss boosting on binned features. Each tree is a complete tree kept in flat arrays."""

    def __init__(self, trees: int = 60, depth: int = 4, rate: float = 0.15, bins: int = 64, ridge: float = 1.0):
        self.trees, self.depth, self.rate, self.bins, self.ridge = trees, depth, rate, bins, ridge
        self.base, self.edges = 0.0, []
        self.feature = self.cut = self.leaf = None

    def binned(self, x: np.ndarray) -> np.ndarray:
        return np.column_stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(self.edges)]).astype(np.int64)

    def fit(self, x: np.ndarray, y: np.ndarray) -> "BoostedTrees":
        n_inner, width = 2**self.depth - 1, x.shape[1]
        self.edges = [np.unique(np.quantile(c, np.linspace(0, 1, self.bins + 1)[1:-1])) for c in x.T]
        mean = float(np.clip(y.mean(), 1e-3, 1 - 1e-3))
        self.base = float(np.log(mean / (1 - mean)))
        self.feature = np.zeros((self.trees, n_inner), np.int64)
        self.cut = np.full((self.trees, n_inner), self.bins, np.int64)
        self.leaf = np.zeros((self.trees, n_inner + 1))
        codes, margin = self.binned(x), np.full(len(y), self.base)
        for t in range(self.trees):
            p = 1 / (1 + np.exp(-margin))
            grad, hess, node = p - y, p * (1 - p), np.zeros(len(y), np.int64)
            for level in range(self.depth):
                first, many = 2**level - 1, 2**level
                best = np.full(many, 1e-6)
                for j in range(width):
                    slot = (node - first) * self.bins + codes[:, j]
                    g = np.bincount(slot, grad, many * self.bins).reshape(many, -1)
                    h = np.bincount(slot, hess, many * self.bins).reshape(many, -1)
                    gl, hl, gt, ht = g.cumsum(1)[:, :-1], h.cumsum(1)[:, :-1], g.sum(1)[:, None], h.sum(1)[:, None]
                    gain = gl**2 / (hl + self.ridge) + (gt - gl) ** 2 / (ht - hl + self.ridge) - gt**2 / (ht + self.ridge)
                    gain[(hl < 1) | (ht - hl < 1)] = 0
                    at = gain.argmax(1)
                    top = gain[np.arange(many), at]
                    better = np.flatnonzero(top > best)
                    best[better] = top[better]
                    self.feature[t, first + better], self.cut[t, first + better] = j, at[better]
                node = 2 * node + 1 + (codes[np.arange(len(y)), self.feature[t, node]] > self.cut[t, node])
            leaf = node - n_inner
            g, h = np.bincount(leaf, grad, n_inner + 1), np.bincount(leaf, hess, n_inner + 1)
            self.leaf[t] = -self.rate * g / (h + self.ridge)
            margin += self.leaf[t][leaf]
        return self

    def score(self, x: np.ndarray) -> np.ndarray:
        """All rows go down each flat tree together, a level a step."""
        margin = np.full(len(x), self.base)
        if self.feature is not None and len(x):
            codes, rows = self.binned(x), np.arange(len(x))
            for feature, cut, leaf in zip(self.feature, self.cut, self.leaf):
                node = np.zeros(len(x), np.int64)
                for _ in range(self.depth):
                    node = 2 * node + 1 + (codes[rows, feature[node]] > cut[node])
                margin += leaf[node - (2**self.depth - 1)]
        return 1 / (1 + np.exp(-margin))


def _measured(docs: DataFrame, keep: list[str]) -> DataFrame:
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = [statistics(t if isinstance(t, str) else None) for t in batch["text"]]
            yield batch[keep].assign(stats=rows)

    kinds = ", ".join(f"{c} {docs.schema[c].dataType.simpleString()}" for c in keep)
    return docs.select(*keep, "text").mapInPandas(run, f"{kinds}, stats array<double>")


def learn(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> BoostedTrees:
    """Fits on at most ``rows`` labelled documents whose id has a remainder other than 0; labels of null are left out, repeated labels count once by their largest."""
    usable = labels.select("doc_id", "quality").filter(F.col("quality").isNotNull() & F.coalesce(id_remainder("doc_id", 5) != 0, F.lit(False)))
    chosen = usable.groupBy("doc_id").agg(F.max("quality").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    known = {r.doc_id: r.quality for r in chosen.collect()}  # bounded by rows
    model = BoostedTrees()
    if not known:
        return model
    ids = docs.sparkSession.createDataFrame([(i,) for i in known], "doc_id long")
    sample = _measured(docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id", "left_semi"), ["doc_id"]).collect()
    sample.sort(key=lambda r: (r.doc_id, r.stats))
    if not sample:
        return model
    return model.fit(np.array([r.stats for r in sample]), np.array([float(known[r.doc_id] > 0) for r in sample]))


def rate(docs: DataFrame, labels: DataFrame, model: BoostedTrees | None = None) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of documents.

    Null and empty texts are scored from statistics of zero. Without labels every score is 0.5. A null
    doc_id is not held out. Repeated rows give repeated results.
    """
    model = model or learn(docs, labels)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            stats = [statistics(t if isinstance(t, str) else None) for t in batch["text"]]
            score = model.score(np.array(stats).reshape(-1, len(FEATURES)))
            yield pd.DataFrame({"doc_id": batch["doc_id"].array, "held_out": batch["held_out"].array, "score": score, "predicted": (score >= THRESHOLD).astype("int32")})

    held = F.coalesce(id_remainder("doc_id", 5) == 0, F.lit(False)).alias("held_out")
    return docs.select("doc_id", held, "text").mapInPandas(run, "doc_id long, held_out boolean, score double, predicted int")


def op3_quality(spark, sf_dir):
    return rate(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
