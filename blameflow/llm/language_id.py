"""Language identification by cross-parsing.

A suffix automaton of labelled text per language accepts every substring of it. A text is parsed greedily
into the longest phrases each automaton knows; the fewer phrases, weighed by the reference's size, the
closer the text is to the language. The parse runs in lockstep over many fixed-length pieces of texts: one
table lookup per byte and language, in numpy.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_remainder, parts, rows_where, tidied

SAMPLE_DOCS = 64  #: labelled documents per language that the automaton may learn from
SAMPLE_BYTES = 24_000  #: bytes per language of them
PIECE = 256
UNKNOWN = "und"
_NEW = np.int32(1 << 30)
_LETTER = re.compile(r"[^\W\d_]")


def fold(text: str) -> bytes:
    """Lower-cased UTF-8 where each byte that is no letter is a space."""
    return text.lower().encode("utf-8", "replace").translate(_FOLD)


_FOLD = bytes(c if 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def suffix_automaton(text: bytes) -> list[dict[int, int]]:
    """Transitions of the smallest automaton that accepts the substrings of text; state 0 is the start."""
    link, length, step = [-1], [0], [{}]
    last = 0
    for c in text:
        new = len(step)
        step.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in step[p]:
            step[p][c] = new
            p = link[p]
        if p >= 0:
            q = step[p][c]
            if length[q] != length[p] + 1:
                copy = len(step)
                step.append(dict(step[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                while p >= 0 and step[p].get(c) == q:
                    step[p][c] = copy
                    p = link[p]
                link[q] = copy
                q = copy
            link[new] = q
        last = new
    return step


class CrossParser:
    """Automata of all languages as flat tables; counts phrases of many texts at once."""

    def __init__(self, references: dict[str, bytes]):
        self.langs = sorted(references)
        seen = sorted(set().union(*references.values())) if references else []
        self.width = len(seen) + 2  # an unseen byte, and the filling behind a text's end
        self.classes = np.full(256, len(seen), np.int32)
        self.classes[seen] = np.arange(len(seen))
        self.classes[0] = len(seen) + 1
        self.tables, self.bits = [], []
        for lang in self.langs:
            steps = suffix_automaton(references[lang])
            start = np.zeros(self.width, np.int32)
            for c, to in steps[0].items():
                start[self.classes[c]] = to * self.width
            table = np.tile(start | _NEW, (len(steps), 1))
            for s, out in enumerate(steps):
                for c, to in out.items():
                    table[s, self.classes[c]] = to * self.width
            table[:, -1] = np.arange(len(steps)) * self.width
            self.tables.append(table.ravel())
            self.bits.append(np.log2(max(2, len(references[lang]))))

    def phrases(self, folded: list[bytes]) -> np.ndarray:
        """Phrases of each text (rows) in each language (columns)."""
        n_pieces = np.array([max(1, -(-len(x) // PIECE)) for x in folded])
        data = b"".join(x.ljust(k * PIECE, b"\0") for x, k in zip(folded, n_pieces.tolist()))
        pieces = np.frombuffer(data, np.uint8).reshape(-1, PIECE)
        counts = np.zeros((len(pieces), len(self.langs)), np.int64)
        for at in range(0, len(pieces), 8192):
            columns = self.classes[np.ascontiguousarray(pieces[at : at + 8192].T)]
            for k, table in enumerate(self.tables):
                state = np.zeros(columns.shape[1], np.int32)
                made = np.ones(columns.shape[1], np.int32)
                for symbols in columns:
                    state += symbols
                    state = table[state]
                    made += state >> 30
                    state &= _NEW - 1
                counts[at : at + 8192, k] = made
        return np.add.reduceat(counts, np.r_[0, np.cumsum(n_pieces)[:-1]]) if len(folded) else counts

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        """The language with the fewest normalised phrases, and one minus its share of the runner-up's."""
        lettered = [bool(t) and bool(_LETTER.search(t)) for t in texts]
        langs, scores = [UNKNOWN] * len(texts), [0.0] * len(texts)
        known = [i for i, x in enumerate(lettered) if x]
        if not known or not self.langs:
            return langs, scores
        folded = [fold(texts[i]) for i in known]
        rate = self.phrases(folded) * np.array(self.bits) / np.array([[len(x)] for x in folded])
        best = rate.argmin(1)
        ordered = np.sort(rate, 1)
        margin = 1 - ordered[:, 0] / ordered[:, 1] if len(self.langs) > 1 else np.ones(len(known))
        for i, b, m in zip(known, best.tolist(), margin.tolist()):
            langs[i], scores[i] = self.langs[b], min(1.0, max(0.0, m))
        return langs, scores


def learn(docs: DataFrame, docs_per_lang: int = SAMPLE_DOCS, bytes_per_lang: int = SAMPLE_BYTES) -> CrossParser:
    """Automata from a bounded sample of labelled rows outside the held-out quarter.

    In each language the rows fall into docs_per_lang buckets by a hash of the id, and each bucket gives its
    row of least hash: bounded, the same in every run, and free of any sort of a hot language.
    """
    rows = docs.select("doc_id", "lang", "text").filter(
        F.col("lang").isNotNull() & F.col("text").isNotNull() & F.coalesce(id_remainder("doc_id", 4) != 2, F.lit(False))
    )
    mark = F.xxhash64("doc_id")
    least = rows.groupBy("lang", F.pmod(mark, F.lit(docs_per_lang)).alias("b")).agg(F.min(mark).alias("mark")).select("mark").collect()
    if not least:
        return CrossParser({})
    marks = [r.mark for r in least]  # languages times docs_per_lang at most
    sample = rows.filter(mark.isin(marks)).select("lang", "doc_id", F.substring("text", 1, bytes_per_lang).alias("text")).distinct().collect()
    held: dict[str, bytes] = {}
    for r in sorted(sample, key=lambda r: (r.lang, r.doc_id)):
        share = max(400, 2 * bytes_per_lang // docs_per_lang)
        held[r.lang] = (held.get(r.lang, b"") + fold(r.text)[:share] + b" ")[:bytes_per_lang]
    return CrossParser(held)


def identify(docs: DataFrame, parser: CrossParser | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row of documents.

    Null texts and texts without a letter are ``und`` with score 0, as all are when nothing is labelled. A
    null doc_id is never held out and never learned from. Repeated rows give repeated results; ties go to the
    first language by name; other columns are not looked at.
    """
    parser = parser or learn(docs)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            texts = batch["text"].tolist()
            texts = [t if isinstance(t, str) else None for t in texts]
            for a, b in parts(texts):
                langs, scores = parser.predict(texts[a:b])
                yield pd.DataFrame({"doc_id": batch["doc_id"].array[a:b], "held_out": batch["held_out"].array[a:b], "lang_pred": langs, "score": scores})

    held = F.coalesce(id_remainder("doc_id", 4) == 2, F.lit(False)).alias("held_out")
    return docs.select("doc_id", held, "text").mapInPandas(tidied(run), "doc_id long, held_out boolean, lang_pred string, score double")


def with_language(docs: DataFrame, parser: CrossParser | None = None) -> DataFrame:
    """The rows of docs, unchanged, whose language is not ``und``."""
    parser = parser or learn(docs)
    return rows_where(docs, lambda texts: [lang != UNKNOWN for lang in parser.predict(texts)[0]])


def op1_language_id(spark, sf_dir):
    return identify(spark.read.parquet(f"{sf_dir}/documents.parquet"))
