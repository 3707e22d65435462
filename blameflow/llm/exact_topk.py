"""Exact top-k by inner product: branch and bound over dimension blocks in vertical layout.

The queries travel, in passes of a bounded size; the candidates stay where they lie. A task reads its
candidates in blocks, dimension by dimension, and adds scores up a few dimensions at a time. What a candidate can
still gain for a query is at most the product of their remaining norms; pairs that cannot reach the query's
k-th best so far are dropped and the rest compacted. The k-th best starts from a bounded sample of candidates, rises
from block to block, and a task gives its k best a query.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

QUERIES_A_PASS = 100_000
NUMBERS_A_PASS = 8_000_000  #: components of all queries of a pass, at 8 bytes each
QUERIES_A_STEP, ROWS_A_BLOCK, DIMENSIONS_A_STEP = 1024, 4096, 16
SEEDS = 2048  #: candidates, those of least hash, that first bounds come from
SPARSE = 0.05  #: share of pairs left, below which they are scored pair by pair
SCALE = 256.0
FOUND = "query_id long, vec_id long, score long"


def quantised(vectors, width: int | None = None) -> np.ndarray:
    """Rows of floor(256 x), padded with zeros (or cut, where a query has nothing there) to one width."""
    rows = [np.floor(np.asarray(v, np.float64) * SCALE) for v in vectors]
    width = max(map(len, rows), default=0) if width is None else width
    out = np.zeros((len(rows), width))
    for i, r in enumerate(rows):
        out[i, : min(len(r), width)] = r[:width]
    return out


class Queries:
    """Queries of a pass with their k best so far: ids, and scores with -inf where there is none yet."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, k: int, floors: np.ndarray | None = None):
        self.ids, self.k = ids, k
        self.order = np.argsort(-np.abs(vectors).sum(0), kind="stable")  # dimensions that weigh most come first
        self.vectors = vectors[:, self.order]
        steps = range(0, vectors.shape[1], DIMENSIONS_A_STEP)
        squares = self.vectors**2
        self.rest = [np.sqrt(squares[:, a + DIMENSIONS_A_STEP :].sum(1)) for a in steps]
        self.floor = np.full(len(ids), -np.inf) if floors is None else floors
        self.best = np.full((len(ids), k), -np.inf)
        self.who = np.full((len(ids), k), np.iinfo(np.int64).max)

    def meet(self, ids: np.ndarray, vectors: np.ndarray) -> None:
        """One block of candidates (rows in any order) against all queries."""
        columns = np.ascontiguousarray(vectors[:, self.order].T)
        squares = columns**2
        steps = list(range(0, len(columns), DIMENSIONS_A_STEP))
        rest = [np.sqrt(squares[a + DIMENSIONS_A_STEP :].sum(0)) for a in steps]
        for at in range(0, len(self.ids), QUERIES_A_STEP):
            q = slice(at, min(len(self.ids), at + QUERIES_A_STEP))
            self._some(q, ids, columns, steps, rest)

    def _some(self, q: slice, ids: np.ndarray, columns: np.ndarray, steps: list[int], rest: list[np.ndarray]) -> None:
        queries, floor = self.vectors[q], np.maximum(self.floor[q], self.best[q, -1])
        score = np.zeros((len(queries), len(ids)))
        pairs = None
        for n, a in enumerate(steps):
            b = a + DIMENSIONS_A_STEP
            if pairs is None:
                score += queries[:, a:b] @ columns[a:b]
                gain = np.outer(self.rest[n][q], rest[n]) * (1 + 1e-9) + 1e-6
                alive = score + gain >= floor[:, None]
                if n + 1 == len(steps) or alive.mean() < SPARSE:
                    pairs = np.nonzero(alive)
                    score = score[pairs]
            else:
                score = score + np.einsum("ij,ij->i", queries[pairs[0], a:b], columns[a:b, pairs[1]].T)
                keep = score + self.rest[n][q][pairs[0]] * rest[n][pairs[1]] * (1 + 1e-9) + 1e-6 >= floor[pairs[0]]
                pairs, score = (pairs[0][keep], pairs[1][keep]), score[keep]
        if pairs is None:
            pairs, score = np.nonzero(np.ones_like(score, bool)), score.ravel()
        fits = (self.ids[q][pairs[0]] != ids[pairs[1]]) & (score >= floor[pairs[0]])
        who, cand, score = pairs[0][fits], ids[pairs[1][fits]], score[fits]
        if not len(who):
            return
        touched = np.unique(who)
        old = np.repeat(touched, self.k)
        who = np.r_[who, old]
        cand, score = np.r_[cand, self.who[q][touched].ravel()], np.r_[score, self.best[q][touched].ravel()]
        by = np.lexsort((cand, -score, who))
        who, cand, score = who[by], cand[by], score[by]
        rank = np.arange(len(who)) - np.searchsorted(who, who, "left")
        top = rank < self.k
        self.best[q.start + who[top], rank[top]] = score[top]
        self.who[q.start + who[top], rank[top]] = cand[top]

    def rows(self) -> pd.DataFrame:
        real = np.isfinite(self.best)
        return pd.DataFrame({"query_id": np.broadcast_to(self.ids[:, None], self.best.shape)[real], "vec_id": self.who[real], "score": self.best[real].astype("int64")})


def top_k(vectors: DataFrame, every: int = 50, k: int = 5) -> DataFrame:
    """query_id, rank, vec_id, score: for each row whose vec_id is divisible by ``every``, its k best other rows.

    Vectors that are null or hold a null, NaN or infinity take no part, nor do null ids. Vectors shorter than others
    count as if zeros followed; all scores are exact integers while they stay below 2**53. Repeated rows
    are candidates each; a query id that several rows have asks once, with the least vector, and its own id is never
    its candidate. Fewer than k candidates give fewer rows, an empty table none. Other columns are not looked at.
    """
    spark = vectors.sparkSession
    fine = F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()
    whole = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").filter(fine & F.coalesce(whole, F.lit(False)))
    asked = rows.filter(F.pmod(F.col("vec_id"), F.lit(every)) == 0).groupBy("vec_id").agg(F.min("embedding").alias("embedding"))
    about = asked.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("embedding")).alias("width")).first()
    schema = "query_id long, rank int, vec_id long, score long"
    if not about.n:
        return spark.createDataFrame([], schema)
    width = max(1, about.width or 0)
    a_pass = max(1, min(QUERIES_A_PASS, NUMBERS_A_PASS // width))
    many = -(-about.n // a_pass)
    seeds = [(r.vec_id, r.embedding) for r in rows.orderBy(F.xxhash64("vec_id", "embedding"), "vec_id").limit(SEEDS).collect()]
    seed_ids, seed_rows = np.array([i for i, _ in seeds], np.int64), quantised([e for _, e in seeds], width)
    out = None
    for turn in range(many):  # one, until the queries pass the bound
        some = asked.filter(F.pmod(F.xxhash64("vec_id"), F.lit(many)) == turn).orderBy("vec_id").collect()
        if not some:
            continue
        ids, held = np.array([r.vec_id for r in some], np.int64), quantised([r.embedding for r in some], width)
        first = Queries(ids, held, k)
        for at in range(0, len(seed_ids), ROWS_A_BLOCK):
            first.meet(seed_ids[at : at + ROWS_A_BLOCK], seed_rows[at : at + ROWS_A_BLOCK])
        sent = spark.sparkContext.broadcast((ids, held, first.best[:, -1]))  # NUMBERS_A_PASS numbers at most

        def search(batches: Iterator[pd.DataFrame], sent=sent) -> Iterator[pd.DataFrame]:
            ids, held, floor = sent.value
            queries = Queries(ids, held, k, floor)
            for batch in batches:
                for at in range(0, len(batch), ROWS_A_BLOCK):
                    part = batch.iloc[at : at + ROWS_A_BLOCK]
                    queries.meet(part["vec_id"].to_numpy(np.int64), quantised(part["embedding"], held.shape[1]))
            yield queries.rows()

        found = rows.mapInPandas(search, FOUND)
        out = found if out is None else out.unionByName(found)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id"))
    return out.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op8_exact_topk(spark, sf_dir):
    return top_k(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


OP8_SQL = """
WITH v AS (SELECT vec_id, [CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT) FOR x IN embedding] AS e FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0),
p AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum([a[1] * a[2] FOR a IN list_zip(q.e, c.e)]) AS BIGINT) AS score FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM p)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 5
"""
