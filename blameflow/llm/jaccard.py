"""Set similarity join on word shingles with PartEnum signatures.

Two sets of similar size whose Jaccard similarity reaches 0.8 differ in at most ``reach`` elements. The
elements' domain is cut into first-level parts, each into three second-level parts. With more first-level
parts than differing pairs can spoil, some part differs in one element at most, so two of its three
sub-parts hold the same elements in both sets: the sets share that pair's signature. Sets of one band of
sizes use one cutting; a set also joins the band below where it may have a smaller partner.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, parts, stored, worker_cache, tidied, tidy
from .components import components

WORDS = 5
NUM, DEN = 4, 5  #: the least similarity, as a fraction
BAND = 1.4  #: a band's longest size over its shortest
SUB = 3  #: second-level parts; all but one of them make a signature
SMALL_RUN = 8  #: sets that share a signature up to this number are compared with each other directly
SIGNATURES_A_BUCKET = 1_500_000
MOST_WORDS_HELD = 200_000  #: a worker keeps the values of the first words it meets; others are computed each time
_P = np.uint64(0x9E3779B97F4A7C15)


def mixed(h: np.ndarray) -> np.ndarray:
    """Finaliser that spreads 64-bit values."""
    with np.errstate(over="ignore"):
        h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


class _Words(dict):
    def __missing__(self, word: bytes) -> int:
        value = xxhash.xxh64_intdigest(word)
        if len(self) < MOST_WORDS_HELD:
            self[word] = value
        return value


def shingles(text: str | None, words: dict | None = None) -> np.ndarray:
    """Sorted distinct 64-bit values of the 5-word shingles; of all words together when there are fewer."""
    found = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not found:
        return np.zeros(0, np.uint64)
    look = (words if words is not None else _Words()).__getitem__
    w = np.fromiter(map(look, found), np.uint64, len(found))
    n = max(1, len(w) - WORDS + 1)
    h = np.full(n, min(len(w), WORDS), np.uint64)
    with np.errstate(over="ignore"):
        for k in range(min(WORDS, len(w))):
            h = mixed(h * _P + w[k : k + n])
    h.sort()
    return h[np.r_[True, h[1:] != h[:-1]]]


def linked(common: int, a: int, b: int) -> bool:
    return DEN * common >= NUM * (a + b - common)


def reach(total: int) -> int:
    """Most elements that may differ between linked sets of this total size."""
    return total - 2 * -(-NUM * total // (NUM + DEN))


@lru_cache(maxsize=4096)
def band(size: int) -> tuple[int, int, int]:
    """Number, least size and end of the band that holds size. Sets below 4 elements link only with equal sets."""
    low, i = 4, 0
    while True:
        end = max(low + 1, int(low * BAND))
        if size < end:
            return i, low, end
        low, i = end, i + 1


@lru_cache(maxsize=4096)
def cutting(end: int) -> tuple[int, int]:
    """First-level parts for sets up to ``end`` (exclusive) and their larger partners, and the parts to spare
    for those whose signature would be empty."""
    small = end - 1
    large = small * DEN // NUM
    k = max(reach(small + s) for s in {large, max(small, large - 1), max(small, large - 2)})
    spoiled = k // 2
    spare = 1 + spoiled // 12
    return spoiled + 1 + spare, spare


def signatures(h: np.ndarray, seed: int = 0) -> np.ndarray:
    """Of one set: in its own band, and in the band below if sets there may link with it."""
    n = len(h)
    if n < 4:
        return np.zeros(0, np.uint64)
    i, low, end = band(n)
    out = [_in_band(h, i, end, seed)]
    if i and NUM * n <= DEN * (low - 1):
        out.append(_in_band(h, i - 1, low, seed))
    return np.concatenate(out)


def _in_band(h: np.ndarray, i: int, end: int, seed: int) -> np.ndarray:
    first, spare = cutting(end)
    salt = np.uint64((seed * 1_000_003 + i + 1) & 0xFFFFFFFF)
    with np.errstate(over="ignore"):
        spread = mixed(h + salt * _P)
        cell = ((spread >> np.uint64(32)) * np.uint64(first * SUB) >> np.uint64(32)).astype(np.int64)
        order = np.argsort(cell, kind="stable")
        cell = cell[order]
        heads = np.flatnonzero(np.r_[True, cell[1:] != cell[:-1]])
        sums = np.zeros(first * SUB, np.uint64)
        sums[cell[heads]] = np.add.reduceat(mixed(spread[order]), heads)
        filled = np.zeros(first * SUB, np.int64)
        filled[cell[heads]] = 1
        whole, count = sums.reshape(first, SUB), filled.reshape(first, SUB)
        value = whole.sum(1, dtype=np.uint64)[:, None] - whole
        empty = count.sum(1)[:, None] - count == 0
        place = (np.arange(first * SUB, dtype=np.uint64) + np.uint64(1)).reshape(first, SUB)
        sig = mixed(mixed(value + place * _P) ^ (salt * np.uint64(0xD6E8FEB86659FD93)))
    if empty.any(1).sum() > spare:
        return sig.ravel()  # so many empty parts that the others may not suffice; both sets of a pair see this
    return sig[~empty]


def sketch(h: np.ndarray) -> bytes:
    """A bit for the parity of each class of elements; at least two bits an element. Where two sketches differ the sets do."""
    if not len(h):
        return b""
    bits = max(64, 1 << int(2 * len(h) - 1).bit_length())
    odd = np.bincount((mixed(h) & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8)).tobytes()


def _folded(s: np.ndarray, size: int) -> np.ndarray:
    return s if len(s) == size else np.bitwise_xor.reduce(s.reshape(-1, size), 0)


def may_link(a: bytes, b: bytes, n_a: int, n_b: int) -> bool:
    """False only where the sets cannot be linked."""
    if NUM * max(n_a, n_b) > DEN * min(n_a, n_b):
        return False
    size = min(len(a), len(b))
    x, y = _folded(np.frombuffer(a, np.uint8), size), _folded(np.frombuffer(b, np.uint8), size)
    return int(np.bitwise_count(x ^ y).sum()) <= reach(n_a + n_b)


SET = "doc_id long, n_shingles long, h1 long, h2 long, sketch binary"


def described(docs: DataFrame) -> DataFrame:
    """Per document the size, a 128-bit value and the sketch of its set."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        words = worker_cache("words", _Words)
        for batch in batches:
            rows = []
            for text in batch["text"]:
                h = shingles(text if isinstance(text, str) else None, words)
                v = xxhash.xxh3_128_digest(h.tobytes())
                rows.append((len(h), *np.frombuffer(v, "<i8").tolist(), sketch(h)))
            out = pd.DataFrame(rows, columns=["n_shingles", "h1", "h2", "sketch"])
            out.insert(0, "doc_id", batch["doc_id"].array)
            yield out

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInPandas(tidied(run), SET)


def _signed(docs: DataFrame, buckets: int) -> DataFrame:
    """Signatures of whole batches, packed by bucket: values, and the ids they belong to."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        words = worker_cache("words", _Words)
        for batch in batches:
            texts, ids = batch["text"].tolist(), batch["doc_id"].to_numpy(np.int64)
            for a, b in parts(texts):
                found = [signatures(shingles(t, words)) for t in texts[a:b]]
                sig, own = np.concatenate(found), np.repeat(ids[a:b], [len(x) for x in found])
                bucket = (sig % np.uint64(buckets)).astype(np.int64)
                order = np.argsort(bucket, kind="stable")
                sig, own, bucket = sig[order], own[order], bucket[order]
                heads = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]]) if len(sig) else np.zeros(0, np.int64)
                ends = np.r_[heads[1:], len(sig)]
                low, high = (own & 0xFFFFFFFF).astype("<u4"), (own >> 32).astype("<i4")
                rows = [(int(bucket[x]), sig[x:y].tobytes(), low[x:y].tobytes(), high[x:y].tobytes()) for x, y in zip(heads.tolist(), ends.tolist())]
                yield pd.DataFrame(rows, columns=["bucket", "sig", "low", "high"])

    return docs.select("doc_id", "text").mapInPandas(tidied(run), "bucket int, sig binary, low binary, high binary")


def _runs(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    heads = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, np.int64)
    return heads, np.diff(np.r_[heads, len(key)])


def met(packed: pd.DataFrame) -> pd.DataFrame:
    """Of one bucket: pairs (a, b) of ids in small runs, pairs with the least id in others, and those runs' members as (run, a)."""
    sig = np.concatenate([np.frombuffer(x, np.uint64) for x in packed["sig"]])
    own = np.concatenate([np.frombuffer(x, "<u4") for x in packed["low"]]).astype(np.int64) | np.concatenate([np.frombuffer(x, "<i4") for x in packed["high"]]).astype(np.int64) << 32
    order = np.lexsort((own, sig))
    sig, own = sig[order], own[order]
    fresh = np.r_[True, (sig[1:] != sig[:-1]) | (own[1:] != own[:-1])] if len(sig) else np.zeros(0, bool)
    sig, own = sig[fresh], own[fresh]
    heads, sizes = _runs(sig)
    rows_a, rows_b = [], []
    for n in range(2, SMALL_RUN + 1):
        at = heads[sizes == n]
        for i in range(n):
            for j in range(i + 1, n):
                rows_a.append(own[at + i])
                rows_b.append(own[at + j])
    large = np.repeat(sizes > SMALL_RUN, sizes)
    first = np.repeat(own[heads], sizes) if len(heads) else own
    later = large.copy()
    later[heads] = False
    rows_a.append(first[later])
    rows_b.append(own[later])
    pairs = np.unique(np.column_stack([np.concatenate(rows_a), np.concatenate(rows_b)]), axis=0)
    n_pairs, members = len(pairs), own[large]
    run = pd.array(np.r_[np.zeros(n_pairs, np.int64), sig[large].view(np.int64)], "Int64")
    run[:n_pairs] = pd.NA
    b = pd.array(np.r_[pairs[:, 1], np.zeros(len(members), np.int64)], "Int64")
    b[n_pairs:] = pd.NA
    out = pd.DataFrame({"run": run, "a": np.r_[pairs[:, 0], members], "b": b})
    tidy()
    return out


def _within_reach(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs whose sketches do not rule a link out."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in batches:
            yield p.loc[[may_link(*x) for x in zip(p["sa"], p["sb"], p["na"], p["nb"])], ["a", "b"]]

    side = lambda x: sets.select(F.col("doc_id").alias(x), F.col("n_shingles").alias(f"n{x}"), F.col("sketch").alias(f"s{x}"))
    return pairs.join(side("a"), "a").join(side("b"), "b").mapInPandas(tidied(run), "a long, b long")


def _verified(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """Pairs whose sets, made from the whole texts again, are linked."""

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        words = worker_cache("words", _Words)
        for batch in batches:
            for a, b in parts(batch["text"].tolist(), 1_000_000):
                some = batch.iloc[a:b]
                yield pd.DataFrame({"doc_id": some["doc_id"], "held": [shingles(t, words).tobytes() for t in some["text"]]})

    def check(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in batches:
            keep = []
            for x, y in zip(p["ha"], p["hb"]):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                keep.append(linked(len(np.intersect1d(x, y, assume_unique=True)), len(x), len(y)))
            yield p.loc[keep, ["a", "b"]]

    needed = pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    sets = stored(docs.join(needed, "doc_id", "left_semi").mapInPandas(tidied(rows), "doc_id long, held binary"), "sets")
    side = lambda x: sets.select(F.col("doc_id").alias(x), F.col("held").alias(f"h{x}"))
    return pairs.join(side("a"), "a").join(side("b"), "b").mapInPandas(tidied(check), "a long, b long")


BLOCK = 1024


def _across(members: DataFrame, buckets: int) -> DataFrame:
    """Pairs of one run and different components whose sketches do not rule a link out.

    members: run, doc_id, n_shingles, sketch, component, n_blocks, block. A run of many members lies in blocks, and
    every two blocks meet in a task's group of their own.
    """
    i, j = F.least("block", "other"), F.greatest("block", "other")
    pairs = members.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n_blocks") - 1)))
    dealt = pairs.withColumn("i", i).withColumn("j", j).withColumn("bucket", F.pmod(F.xxhash64("run", "i", "j"), F.lit(buckets)))

    def run(own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values(["run", "i", "j", "doc_id"], kind="stable")
        out = []
        for (_, i, j), g in own.groupby(["run", "i", "j"], sort=False):
            ids, n, comp, block = g["doc_id"].to_numpy(), g["n_shingles"].to_numpy(), g["component"].to_numpy(), g["block"].to_numpy()
            if len(np.unique(comp)) < 2:
                continue
            size = min(map(len, g["sketch"]))
            bits = np.stack([_folded(np.frombuffer(s, np.uint8), size) for s in g["sketch"]])
            for x in range(len(ids) - 1):
                fit = np.arange(x + 1, len(ids))
                fit = fit[(comp[fit] != comp[x]) & (NUM * np.maximum(n[fit], n[x]) <= DEN * np.minimum(n[fit], n[x]))]
                if i != j:
                    fit = fit[block[fit] != block[x]]
                if not len(fit):
                    continue
                total = n[fit] + n[x]
                fit = fit[np.bitwise_count(bits[fit] ^ bits[x]).sum(1, dtype=np.int64) <= total - 2 * -(-NUM * total // (NUM + DEN))]
                if len(fit):
                    out.append(np.column_stack([np.minimum(ids[fit], ids[x]), np.maximum(ids[fit], ids[x])]))
        pairs = np.unique(np.concatenate(out), axis=0) if out else np.zeros((0, 2), np.int64)
        return pd.DataFrame(pairs, columns=["a", "b"])

    return dealt.select("bucket", "run", "i", "j", "block", "doc_id", "n_shingles", "sketch", "component").groupBy("bucket").applyInPandas(run, "a long, b long").distinct()


def classes(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of documents.

    Texts that are null or have no word have an empty set and stay alone. Equal sets are one vertex, found by
    a 128-bit value, so copies are never compared. Rows of one doc_id are one vertex as well. A null doc_id
    links with nothing; its component is null unless an equal set has an id. Longest texts count whole.

    Only sets that share a signature are compared. A signature that many sets share is first compared with
    its least id alone; where that does not put all of them into one component, the rest are compared in
    blocks, by sketches.
    """
    spark: SparkSession = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    sets = stored(described(docs), "described")
    filled = sets.filter("n_shingles > 0")
    heads = cut(filled.groupBy("h1", "h2").agg(F.min("doc_id").alias("head"), F.max("n_shingles").alias("n")))
    sizes = heads.filter("n >= 4").agg(F.sum("n").alias("n")).first().n or 0
    buckets = max(64, -(-2 * sizes // (3 * SIGNATURES_A_BUCKET)))
    chosen = heads.filter("head is not null and n >= 4").select(F.col("head").alias("doc_id"))
    signed = _signed(docs.filter("text is not null").join(chosen, "doc_id", "left_semi"), buckets)
    found = stored(signed.groupBy("bucket").applyInPandas(met, "run long, a long, b long"), "met")
    vertex = filled.join(chosen, "doc_id", "left_semi").dropDuplicates(["doc_id"])
    pairs = found.filter("b is not null").select("a", "b").distinct()
    links = cut(_verified(cut(_within_reach(pairs, vertex)), docs.filter("text is not null")))
    grouped = components(links)

    wide = found.filter("run is not null").select("run", F.col("a").alias("doc_id"))
    named = wide.join(grouped.withColumnRenamed("id", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    named = cut(named)
    split = named.groupBy("run").agg(F.count(F.lit(1)).alias("m"), F.min("component").alias("x"), F.max("component").alias("y")).filter("x <> y")
    n_blocks = F.ceil(F.col("m") / BLOCK).cast("int")
    open_runs = named.join(split.select("run", n_blocks.alias("n_blocks")), "run").join(vertex.select("doc_id", "n_shingles", "sketch"), "doc_id")
    open_runs = open_runs.withColumn("block", F.pmod(F.xxhash64("doc_id"), F.col("n_blocks")).cast("int"))
    more = cut(_verified(cut(_across(open_runs, buckets)), docs.filter("text is not null")))
    if not more.isEmpty():
        grouped = components(links.unionByName(more))

    heads = heads.select("h1", "h2", "head")
    named = sets.select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("h1")).otherwise(F.coalesce("doc_id", F.lit(0))).alias("h1"), F.when(F.col("n_shingles") > 0, F.col("h2")).otherwise(0).alias("h2"))
    whole = named.join(heads, ["h1", "h2"], "left").withColumn("id", F.coalesce("head", "doc_id"))
    whole = whole.join(grouped, "id", "left")
    return whole.select("doc_id", "n_shingles", F.coalesce("component", "id").alias("component_id"))


def op4_jaccard_join(spark, sf_dir):
    return classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP4_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
g AS (SELECT DISTINCT doc_id, CASE WHEN len(ws) < 5 THEN array_to_string(ws, ' ') ELSE array_to_string(ws[i : i + 4], ' ') END AS s
      FROM (SELECT doc_id, ws, unnest(range(1, greatest(2, len(ws) - 3))) AS i FROM w WHERE len(ws) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM g x JOIN g y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM p JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * c >= 80 * (na.n + nb.n - c)),
r AS (SELECT doc_id AS id, doc_id AS c FROM documents UNION SELECT l.b, r.c FROM r JOIN l ON l.a = r.id)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, m.c AS component_id
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT id, min(c) AS c FROM r GROUP BY id) m ON m.id = d.doc_id
"""
