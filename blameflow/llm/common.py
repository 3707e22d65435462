"""Helpers shared by the corpus operators: scratch space, stored steps, batch slicing."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Characters that end a word: the space and the controls 09 to 0D.
WORD_BREAKS = " \t\n\x0b\x0c\r"


_OWN: dict[str, str] = {}


def scratch(spark: SparkSession) -> str:
    """The shared folder named by ``spark.checkpoint.dir``. On one machine, where it is unset (tests), a folder of our
    own; on a cluster that would be seen by one machine only, so it is an error there."""
    sc = spark.sparkContext
    path = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if path:
        return path.rstrip("/")
    if not re.fullmatch(r"local(\[.*\])?", sc.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
    if sc.applicationId not in _OWN:
        _OWN[sc.applicationId] = tempfile.mkdtemp(prefix="blameflow-")
        atexit.register(shutil.rmtree, _OWN[sc.applicationId], ignore_errors=True)
    return _OWN[sc.applicationId]


def scratch_path(spark: SparkSession, kind: str) -> str:
    return f"{scratch(spark)}/{kind}-{uuid.uuid4().hex}"


def stored(df: DataFrame, kind: str = "table") -> DataFrame:
    """Computed once, into a table in shared storage: it survives lost executors, and later readers start from it."""
    path = scratch_path(df.sparkSession, kind)
    df.write.parquet(path)
    held = df.sparkSession.read.schema(df.schema).parquet(path)
    held._scratch_path = path
    return held


def cut(df: DataFrame) -> DataFrame:
    return stored(df, "cut")


def discard(df: DataFrame) -> None:
    """Deletes what stored() wrote, once nothing will read it again."""
    path = df.__dict__.pop("_scratch_path", None)
    if path:
        sc = df.sparkSession.sparkContext
        p = sc._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)


def id_remainder(doc_id: str, modulus: int) -> Column:
    return F.crc32(F.col(doc_id).cast("string")) % modulus


def n_words(text: Column) -> Column:
    """Number of runs free of word breaks; 0 for null."""
    spaced = F.translate(text, WORD_BREAKS, " " * len(WORD_BREAKS))
    return F.coalesce(F.size(F.array_remove(F.split(spaced, " "), "")), F.lit(0)).cast("long")


def parts(texts: list, most_chars: int = 1_500_000) -> Iterator[tuple[int, int]]:
    """Bounds of consecutive slices of about most_chars characters, so that work arrays stay small."""
    start = size = 0
    for i, text in enumerate(texts):
        size += len(text or "")
        if size >= most_chars:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def worker_cache(name: str, make):
    """What a Python worker keeps between its tasks; code that travels by value has no module to keep it in."""
    import sys
    import types

    held = sys.modules.setdefault("_blameflow_worker", types.ModuleType("_blameflow_worker")).__dict__
    if name not in held:
        held[name] = make()
    return held[name]


def rows_where(docs: DataFrame, judge) -> DataFrame:
    """The rows of docs, with all columns as they are, whose text the function keeps: it takes a list of texts
    and returns as many booleans. Rows are judged where they lie, so nothing is moved between machines."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            texts = batch.column(batch.schema.get_field_index("text")).to_pylist()
            keep = [k for a, b in parts(texts) for k in judge(texts[a:b])]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(tidied(run), docs.schema)


def tidied(run):
    """The same function of batches; after its last one the worker gives freed memory back to the system, since
    idle workers stay."""

    def whole(batches):
        yield from run(batches)
        tidy()

    return whole


def tidy() -> None:
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # not this C library
        pass
