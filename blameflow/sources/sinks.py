"""Where violations, scores and explanations go."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_violations(violations: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Parquet with a folder per rule, so that one rule's violations are read alone."""
    violations.write.mode(mode).partitionBy("rule").parquet(path)


def write_scores(scores: DataFrame, path: str, mode: str = "overwrite") -> None:
    scores.write.mode(mode).partitionBy("source").parquet(path)


def write_explanation(explanation: DataFrame, path: str, mode: str = "overwrite") -> None:
    explanation.write.mode(mode).json(path)


def violation_batches(path: str):
    """A foreachBatch function that appends violations; a batch that runs again overwrites its own folder."""

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return put
