"""Results of steps, written to shared scratch storage: a lost executor loses nothing, and later plans start from them."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}


def scratch(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``. On one machine, where it is unset, a folder of our own; on a
    cluster that would lie on one machine only, so it is an error there."""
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


def cut(df: DataFrame) -> DataFrame:
    """The rows, computed once and read back from a table in scratch storage."""
    path = f"{scratch(df.sparkSession)}/state-{uuid.uuid4().hex}"
    df.write.parquet(path)
    held = df.sparkSession.read.schema(df.schema).parquet(path)
    held._scratch_path = path
    return held


def discard(df: DataFrame) -> None:
    """Deletes what cut() wrote, once nothing will read it again."""
    path = df.__dict__.pop("_scratch_path", None)
    if path:
        sc = df.sparkSession.sparkContext
        p = sc._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)
