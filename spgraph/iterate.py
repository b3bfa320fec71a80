"""Loops over DataFrames whose rounds are tables in the shared folder.

A round writes what it found and nothing else; what was found so far is a scan of
all rounds' tables together.  So plans do not grow with the number of rounds, an
executor's loss costs a round at most, and writing is linear in the result.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from spgraph.storage import drop, materialize, new_path, remove


class Rounds:
    """Tables of one schema, one a round."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.path, self.schema, self.paths = spark, new_path(spark, name), None, []

    def add(self, df: DataFrame) -> DataFrame:
        """Write a round and return a scan of it."""
        self.schema = self.schema or df.schema
        self.paths.append(f"{self.path}/{len(self.paths)}")
        df.write.parquet(self.paths[-1])
        return self.spark.read.schema(self.schema).parquet(self.paths[-1])

    def whole(self) -> DataFrame:
        """A scan of all rounds."""
        return self.spark.read.schema(self.schema).parquet(*self.paths)

    def clear(self) -> None:
        remove(self.spark, self.path)


def fixpoint(state: DataFrame, step: Callable[[DataFrame, int], DataFrame], changed: Callable[[DataFrame, DataFrame], int], max_rounds: int | None = None, trace: list | None = None) -> DataFrame:
    """Apply ``step`` until ``changed(old, new)`` is 0 or ``max_rounds`` have passed."""
    k, state = 0, materialize(state, "state")
    while max_rounds is None or k < max_rounds:
        k += 1
        after = materialize(step(state, k), "state")
        n = changed(state, after)
        if trace is not None:
            trace.append({"round": k, "changed": n})
        drop(state)
        state = after
        if n == 0:
            break
    return state
