"""Dense vertex relabelling: any ids to 0..n-1, and back.

``sorted`` keeps the order of the ids: one range shuffle, then a narrow pass
that adds each partition's offset.  ``hash`` spreads ids by hash and needs no
sampling pass; its numbering is arbitrary but fixed once written.  Neither uses
a global window; only one count per partition reaches the driver.
"""

from __future__ import annotations

from itertools import accumulate

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.storage import materialize

ROW_BITS = 33  # monotonically_increasing_id keeps the row number in its lower 33 bits


def dense_ids(df: DataFrame, col: str, order: str = "sorted", nulls: bool = False) -> DataFrame:
    """``(sparse_id, dense_id)`` of the distinct values of ``col``; nulls get no id unless ``nulls`` (then the last)."""
    if order not in ("sorted", "hash"):
        raise ValueError("order must be 'sorted' or 'hash'")
    ids = df.select(F.col(col).alias("sparse_id")).distinct()
    if not nulls:
        ids = ids.where("sparse_id is not null")
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if order == "sorted":
        key = F.col("sparse_id").asc_nulls_last()
        placed = ids.repartitionByRange(n, key).sortWithinPartitions(key)
    else:
        placed = ids.repartition(n, "sparse_id")
    written = materialize(placed.select("sparse_id", F.monotonically_increasing_id().alias("at")), "dense")
    sizes = {r.part: r.n for r in written.groupBy(F.shiftright("at", ROW_BITS).alias("part")).agg(F.count("*").alias("n")).collect()}  # a row a partition
    parts = sorted(sizes)
    starts = dict(zip(parts, accumulate([0, *(sizes[p] for p in parts)]), strict=False))
    offset = F.lit(0).cast("long")
    if starts:
        offset = F.element_at(F.create_map(*[F.lit(x).cast("long") for p in parts for x in (p, starts[p])]), F.shiftright("at", ROW_BITS))
    return written.select("sparse_id", (offset + F.col("at").bitwiseAND(F.lit((1 << ROW_BITS) - 1))).alias("dense_id"))


def encode(edges: DataFrame, src_map: DataFrame, dst_map: DataFrame | None = None, src: str = "i", dst: str = "j") -> DataFrame:
    """Edge ends from sparse to dense ids; edges whose ends have no id are left out."""
    dst_map = src_map if dst_map is None else dst_map
    left = src_map.select(F.col("sparse_id").alias(src), F.col("dense_id").alias("_src"))
    right = dst_map.select(F.col("sparse_id").alias(dst), F.col("dense_id").alias("_dst"))
    rest = [c for c in edges.columns if c not in (src, dst)]
    return edges.join(left, src).join(right, dst).select(F.col("_src").alias(src), F.col("_dst").alias(dst), *rest)


def decode(df: DataFrame, mapping: DataFrame, col: str, name: str | None = None) -> DataFrame:
    """A dense id column back to sparse ids."""
    back = mapping.select(F.col("dense_id").alias(col), F.col("sparse_id").alias("_sparse"))
    return df.join(back, col).select(*[F.col("_sparse").alias(name or col) if c == col else F.col(c) for c in df.columns])
