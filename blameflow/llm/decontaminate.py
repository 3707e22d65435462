"""Benchmark decontamination: every passage of the corpus queries a BM25 index of the test items.

The index is small and the corpus large, so the index travels. Impacts are normalised by an item's score for
its own words, so one threshold serves all items. The block maxima of a passage's lists are added up for all passages
of a batch together; a block whose sum stays below the threshold is skipped, and in the others a WAND
pivot walks the inverted lists. What is retrieved counts only if the words of the item's question and of its
answer both lie there in order.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, parts, rows_where, tidied

K1, B = 1.2, 0.75
THRESHOLD = 0.5  #: of an item's score for its own words
OVERLAP = 0.5  #: of the question's and of the answer's word triples
UNIT = 64  #: words of an item that are indexed together
LEAST_WORDS = 6  #: shorter items are looked for as they are, word by word: their scores say too little
BLOCK = 8  #: units whose impacts share a maximum
INDEX_WORDS = 60_000  #: words of test items in one index; more items take more passes
_PLAIN = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))
#: Scripts written without blanks between words: each character is a word.
_WIDE = re.compile("[\u0e00-\u0eff\u1000-\u109f\u1780-\u17ff\u2e80-\u312f\u31a0-\u9fff\uf900-\ufaff\U00020000-\U0003ffff]")


def words_of(text: str | None) -> list[bytes]:
    """Lower-cased words without ASCII punctuation; in scripts without blanks, characters."""
    text = (text or "").lower()
    if not text.isascii() and _WIDE.search(text):
        text = _WIDE.sub(r" \g<0> ", text)
    return text.encode("utf-8", "replace").translate(_PLAIN).split()


def units_of(words: list[bytes]) -> list[list[bytes]]:
    """An item's words in parts of UNIT at most."""
    n = -(-len(words) // UNIT)
    return [words[j * len(words) // n : (j + 1) * len(words) // n] for j in range(n)]


def question_and_answer(text: str) -> tuple[list[bytes], list[bytes]]:
    """The answer is the last sentence; where there is one alone, the second half of the words."""
    body = text.strip()
    at = max(body.rfind(x, 0, len(body) - 1) for x in (". ", "? ", "! ", ".\n", "?\n", "!\n"))
    if at > 0 and len(words_of(body[at + 1 :])) >= 3 and len(words_of(body[: at + 1])) >= 3:
        return words_of(body[: at + 1]), words_of(body[at + 1 :])
    w = words_of(body)
    return w[: len(w) // 2], w[len(w) // 2 :]


def triples(words: list[bytes]) -> set:
    return {tuple(words[i : i + 3]) for i in range(max(1, len(words) - 2))} if words else set()


class BlockMaxIndex:
    """Inverted lists of item units with the greatest impact of each list and of each block of postings."""

    def __init__(self, items: list[tuple[int, str]], stats: tuple[dict[bytes, int], int, float] | None = None):
        """stats: of all test items, the units that hold each word, the number of units, and their mean length;
        without them, those of the given items."""
        worded = [(i, t, words_of(t)) for i, t in items]
        long_items = [x for x in worded if len(x[2]) >= LEAST_WORDS]
        self.short: dict[bytes, list[tuple[int, list[bytes]]]] = {}
        for i, _, w in worded:
            if 0 < len(w) < LEAST_WORDS:
                self.short.setdefault(w[0], []).append((i, w))
        self.items = [(i, *map(triples, question_and_answer(t)), len(w)) for i, t, w in long_items]
        self.owner: list[int] = []
        units: list[list[bytes]] = []
        for k, (_, _, w) in enumerate(long_items):
            for unit in units_of(w):
                units.append(unit)
                self.owner.append(k)
        counts = [Counter(u) for u in units]
        own = Counter(w for c in counts for w in c)
        df, total, mean = stats if stats else (own, len(units), sum(map(len, units)) / max(1, len(units)))
        df = {w: df[w] for w in own}
        self.vocabulary = {w: i for i, w in enumerate(sorted(df))}
        lists: list[list[tuple[int, float]]] = [[] for _ in self.vocabulary]
        for u, c in enumerate(counts):
            long = K1 * (1 - B + B * len(units[u]) / mean)
            impact = {w: math.log(1 + (total - df[w] + 0.5) / (df[w] + 0.5)) * n * (K1 + 1) / (n + long) for w, n in c.items()}
            own = sum(impact.values())
            for w, x in impact.items():
                lists[self.vocabulary[w]].append((u, x / own))
        self.units = [[u for u, _ in x] for x in lists]
        self.impacts = [[v for _, v in x] for x in lists]
        self.stride = max(map(len, units), default=1)  # passages are two strides long and start at each: a unit lies whole in one
        n_blocks = -(-len(units) // BLOCK)
        self.block_most = np.zeros((len(lists) + 1, n_blocks), np.float32)
        for t, postings in enumerate(lists):
            for u, v in postings:
                self.block_most[t, u // BLOCK] = max(self.block_most[t, u // BLOCK], v)

    def retrieve(self, terms: list[int], block: int, threshold: float = THRESHOLD) -> list[tuple[int, float]]:
        """Units of one block whose score for the distinct terms reaches the threshold: lists ordered by their
        next unit, up to the pivot whose summed maxima can reach it."""
        low, end = block * BLOCK, (block + 1) * BLOCK
        cursors = []
        for t in terms:
            at = bisect_left(self.units[t], low)
            if at < len(self.units[t]) and self.units[t][at] < end:
                cursors.append([self.units[t][at], at, t, float(self.block_most[t, block])])
        out = []
        while cursors:
            cursors.sort()
            bound, pivot = 0.0, -1
            for k, c in enumerate(cursors):
                bound += c[3]
                if bound >= threshold - 1e-6:
                    pivot = k
                    break
            if pivot < 0:
                break
            unit = cursors[pivot][0]
            if cursors[0][0] == unit:
                score = sum(self.impacts[c[2]][c[1]] for c in cursors if c[0] == unit)
                if score >= threshold:
                    out.append((unit, score))
                unit += 1
            alive = []
            for c in cursors:
                held = self.units[c[2]]
                if c[0] < unit:
                    c[1] = bisect_left(held, unit, c[1])
                    if c[1] == len(held) or held[c[1]] >= end:
                        continue
                    c[0] = held[c[1]]
                alive.append(c)
            cursors = alive
        return out

    def hopeful(self, ids: list[np.ndarray], threshold: float = THRESHOLD) -> Iterator[tuple[int, int, list[int], list[int]]]:
        """Of many texts' term numbers: (text, passage, terms, blocks whose maxima reach the threshold)."""
        none, many = len(self.block_most) - 1, len(self.block_most)
        strides = [max(1, -(-len(x) // self.stride) - 1) for x in ids]
        first = np.cumsum([0, *strides])
        keys = []
        for k, x in enumerate(ids):
            at = np.flatnonzero(x != none)
            step, term = at // self.stride, x[at]
            keys.append((first[k] + step[step < strides[k]]) * many + term[step < strides[k]])
            keys.append((first[k] + step[step > 0] - 1) * many + term[step > 0])
        pairs = np.concatenate(keys)
        pairs.sort()
        pairs = pairs[np.r_[True, pairs[1:] != pairs[:-1]]] if len(pairs) else pairs
        passage, term = pairs // many, pairs % many
        heads = np.flatnonzero(np.r_[True, passage[1:] != passage[:-1]]) if len(pairs) else np.zeros(0, np.int64)
        ends = np.r_[heads[1:], len(pairs)]
        for at in range(0, len(heads), 2048):
            a, b = heads[at : at + 2048], ends[at : at + 2048]
            bound = np.add.reduceat(self.block_most[term[a[0] : b[-1]]], a - a[0])
            for row in np.flatnonzero(bound.max(1) >= threshold - 1e-4).tolist():
                k = int(np.searchsorted(first, passage[a[row]], "right")) - 1
                yield k, int(passage[a[row]] - first[k]), term[a[row] : b[row]].tolist(), np.flatnonzero(bound[row] >= threshold - 1e-4).tolist()

    def quoted(self, words: list[bytes]) -> set[int]:
        """Short items whose words stand in the text one after the other."""
        out = set()
        for head in self.short.keys() & set(words):
            at = -1
            for _ in range(words.count(head)):
                at = words.index(head, at + 1)
                out.update(i for i, w in self.short[head] if words[at : at + len(w)] == w)
        return out

    def search(self, texts: list[str | None]) -> list[dict[int, tuple[float, float, float]]]:
        """Verified items of whole texts: for each, item -> best score, question and answer overlap. A short item counts
        where its words stand in a row."""
        found: list[dict[int, tuple[float, float, float]]] = [{} for _ in texts]
        if not self.owner and not self.short:
            return found
        words = [words_of(t) for t in texts]
        if self.short:
            for own, w in zip(found, words):
                own.update((i, (1.0, 1.0, 1.0)) for i in self.quoted(w))
        if not self.owner:
            return found
        ids = [np.fromiter(map(self.vocabulary.get, w, repeat(len(self.block_most) - 1)), np.int64, len(w)) for w in words]
        for k, passage, terms, blocks in self.hopeful(ids):
            for block in blocks:
                for unit, score in self.retrieve(terms, block):
                    item, question, answer, n = self.items[self.owner[unit]]
                    a = passage * self.stride
                    here = triples(words[k][max(0, a - n) : a + 2 * self.stride + n])
                    q, x = len(question & here) / max(1, len(question)), len(answer & here) / max(1, len(answer))
                    if q >= OVERLAP and x >= OVERLAP:
                        old = found[k].get(item, (0.0, 0.0, 0.0))
                        found[k][item] = (max(score, old[0]), max(q, old[1]), max(x, old[2]))
        return found


def _statistics(items: DataFrame) -> tuple[DataFrame, int, float]:
    """Over the units of all items: (word, df), how many there are, and their mean length."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for text in batch["text"]:
                w = words_of(text)
                if len(w) >= LEAST_WORDS:
                    rows += [(sorted(set(u)), len(u)) for u in units_of(w)]
            yield pd.DataFrame(rows, columns=["words", "n"])

    units = cut(items.select("text").mapInPandas(run, "words array<binary>, n int"))
    row = units.agg(F.count(F.lit(1)).alias("n"), F.avg("n").alias("mean")).first()
    df = units.select(F.explode("words").alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("df"))
    return cut(df), row.n, row.mean or 1.0


def _indexes(items: DataFrame) -> Iterator[BlockMaxIndex]:
    """An index for each pass; scores are by the statistics of all items, so they do not depend on the passes."""
    rows = items.select("item_id", "text").filter("item_id is not null and text is not null").distinct()
    df, n, mean = _statistics(rows)

    def made(held: list) -> BlockMaxIndex:
        words = sorted({w for _, t in held for w in words_of(t)})
        asked = items.sparkSession.createDataFrame([(bytearray(w),) for w in words], "word binary")
        own = {bytes(r.word): r.df for r in df.join(F.broadcast(asked), "word").collect()}  # INDEX_WORDS at most
        return BlockMaxIndex(held, (own, n, mean))

    held: list = []
    size = 0
    for r in rows.orderBy("item_id", "text").toLocalIterator():
        held.append((r.item_id, r.text))
        size += len(words_of(r.text)) + 1
        if size >= INDEX_WORDS:
            yield made(held)
            held, size = [], 0
    if held:
        yield made(held)


def contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """Pairs (doc_id, item_id, score, question_overlap, answer_overlap): the documents that hold a test item.

    Null and empty texts hold none, and null items and items without a word are in none. Items of fewer than LEAST_WORDS
    words are looked for as they are, word by word, and have scores of 1. A document with several items has a row for
    each; repeated rows are judged each; no documents or no items give none; other columns are not looked at. More
    items than fit one index are searched for in passes; all use the term statistics of all items.
    """
    out = None
    for index in _indexes(items):

        def run(batches: Iterator[pd.DataFrame], index=index) -> Iterator[pd.DataFrame]:
            for batch in batches:
                texts = [t if isinstance(t, str) else None for t in batch["text"]]
                for a, b in parts(texts):
                    rows = [(doc, item, *x) for doc, found in zip(batch["doc_id"].array[a:b], index.search(texts[a:b])) for item, x in found.items()]
                    if rows:
                        yield pd.DataFrame(rows, columns=["doc_id", "item_id", "score", "question_overlap", "answer_overlap"])

        found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInPandas(tidied(run), "doc_id long, item_id long, score double, question_overlap double, answer_overlap double")
        out = found if out is None else out.unionByName(found)
    if out is None:
        return docs.sparkSession.createDataFrame([], "doc_id long, item_id long, score double, question_overlap double, answer_overlap double")
    return out


def without_items(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The rows of docs, unchanged, that hold no test item."""
    for index in _indexes(items):
        docs = rows_where(docs, lambda texts, index=index: [not found for found in index.search(texts)])
    return docs


def op5_decontamination(spark, sf_dir):
    return contaminated(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
