"""Small helpers that the operators of this subpackage share."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Hashable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space as the contracts spell it: space and the controls tab to carriage return.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, by a path that only Spark needs to understand."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def only(df: DataFrame, *columns: str) -> DataFrame:
    """The named columns and no others, so that extra columns can never clash with an operator's own."""
    return df.select(*[F.col(c) for c in columns])


class Memo(dict):
    """A dictionary that computes what it lacks and forgets what was not asked for lately.

    It keeps two generations of at most ``bound`` keys each; the bound limits
    memory only, as a forgotten key is computed again.
    """

    def __init__(self, compute: Callable[[Hashable], object], bound: int = 200_000):
        super().__init__()
        self.compute, self.bound, self.older = compute, bound, {}

    def __missing__(self, key):
        found = self.older.get(key)
        if found is None:
            found = self.compute(key)
        if len(key) <= 64:  # long keys rarely come twice
            if len(self) >= self.bound:
                self.older = dict(self)
                self.clear()
            self[key] = found
        return found


def trimmed(run: Callable) -> Callable:
    """``run`` over Arrow batches, giving freed memory back to the system at the end of each partition.

    Python workers live on between stages, next to a JVM that needs the memory.
    """

    def whole(batches):
        yield from run(batches)
        pa.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
        if trim is not None:
            trim(0)

    return whole
