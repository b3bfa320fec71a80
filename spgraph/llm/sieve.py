"""Sieves: bitmaps of keys that let most other keys be left out before a shuffle.

A key that is in the table always passes; of the others about one in 200 passes too
while :data:`BITS` suffice (at four million keys), more beyond.  So a sieve never
decides alone: what passes is joined with the table itself.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Bits at most (8 MB), bits a key below that, and bits that each key sets.
BITS, EACH, HASHES = 1 << 26, 16, 3


class Sieve:
    """The longs in the column ``key`` of a table, none of them null."""

    def __init__(self, keys: DataFrame, key: str):
        self.bits = 64
        n = keys.count()
        while self.bits < min(BITS, EACH * n):
            self.bits *= 2
        places = F.explode(F.array(*[self._place(F.col(key), k) for k in range(HASHES)])).alias("at")
        words = keys.select(places).groupBy(F.shiftright("at", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at & 63 as int))")).alias("bits"))
        found = words.toArrow()  # at most BITS / 64 rows
        table = np.zeros(self.bits // 64, np.int64)
        table[found["word"].to_numpy()] = found["bits"].to_numpy()
        self.words = keys.sparkSession.sparkContext.broadcast(table)

    def _place(self, key: Column, k: int) -> Column:
        """One of a key's bits: keys are hashes, so shifts of them do."""
        return F.shiftrightunsigned(key, 19 * k).bitwiseAND(F.lit(self.bits - 1).cast("long"))

    def passes(self):
        """``keys -> mask``, to be called in tasks on arrays of longs."""
        words, bits = self.words, self.bits

        def run(keys: np.ndarray) -> np.ndarray:
            out, keys = np.ones(keys.size, bool), keys.view(np.uint64)
            for k in range(HASHES):
                at = (keys >> np.uint64(19 * k)) & np.uint64(bits - 1)
                out &= (words.value[(at >> np.uint64(6)).astype(np.int64)].view(np.uint64) >> (at & np.uint64(63))) & np.uint64(1) == 1
            return out

        return run

    def column(self, key: str) -> Column:
        """Whether the column ``key`` passes."""
        run = self.passes()

        @F.arrow_udf("boolean")
        def passed(keys: pa.Array) -> pa.Array:
            return pa.array(run(keys.to_numpy(zero_copy_only=False)))

        return passed(F.col(key))
