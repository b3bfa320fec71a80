"""Relational operators around the graph methods: range, as-of and theta joins, salting, and grouped top-k."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def top_per_group(df: DataFrame, group: list[str], order: list[Column], k: int) -> DataFrame:
    """The first ``k`` rows of each group; the window keeps at most k rows of a group on each side of the shuffle."""
    w = Window.partitionBy(*group).orderBy(*order)
    return df.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def range_join(left: DataFrame, right: DataFrame, on: list[str], lt: str, rt: str, within: int) -> DataFrame:
    """Rows of equal ``on`` whose long columns ``lt`` and ``rt`` differ by at most ``within``.

    Both sides are cut into buckets of that width and the right one also joins its
    two neighbours, so the join is an equi-join and the range a filter.
    """
    bucket = F.floor(F.col(lt) / within)
    near = F.explode(F.array(*[F.floor(F.col(rt) / within) + d for d in (-1, 0, 1)]))
    joined = left.withColumn("_bucket", bucket).join(right.withColumn("_bucket", near), [*on, "_bucket"])
    return joined.where(F.abs(F.col(lt) - F.col(rt)) <= within).drop("_bucket")


def asof_join(left: DataFrame, right: DataFrame, on: list[str], lt: str, rt: str, value: str) -> DataFrame:
    """``left`` with the ``value`` of the last right row of equal ``on`` at or before ``lt``; one pass over the union, no pairs."""
    a = left.withColumn("_t", F.col(lt)).withColumn("_side", F.lit(1)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(*on, F.col(rt).alias("_t"), F.lit(0).alias("_side"), F.col(value).alias("_v"))
    w = Window.partitionBy(*on).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(value, F.last("_v", ignorenulls=True).over(w))
    return both.where("_side = 1").drop("_t", "_side", "_v")


def previous(df: DataFrame, on: list[str], ts: str, id_col: str, value: str) -> DataFrame:
    """``df`` with ``value``: the ``id_col`` of the row before, by ``ts`` and ``id_col``, among rows of equal ``on``; null for the first.

    Few hot keys would be as few tasks, so the order is taken within each day of a
    key; the first row of a day gets the last of the day before from a table with
    one row a key and day.  Rows without a time come first, as in any ascending order.
    """
    days = df.withColumn("_day", F.to_date(ts))
    own = Window.partitionBy(*on, "_day").orderBy(ts, id_col)
    last = days.groupBy(*on, "_day").agg(F.max_by(id_col, F.struct(ts, id_col)).alias("_last"))
    carried = F.lag("_last").over(Window.partitionBy(*on).orderBy("_day"))
    ends = last.select(*[F.col(c).alias(f"_on_{c}") for c in on], F.col("_day").alias("_on_day"), carried.alias("_before"))
    numbered = days.withColumn("_n", F.row_number().over(own)).withColumn("_own", F.lag(id_col).over(own))
    same = [F.col(c).eqNullSafe(F.col(f"_on_{c}")) for c in on] + [F.col("_day").eqNullSafe(F.col("_on_day"))]
    first = F.when(F.col("_n") == 1, F.col("_before")).otherwise(F.col("_own"))
    joined = numbered.join(ends, same)
    return joined.withColumn(value, first).select(*df.columns, value)


def salted_join(big: DataFrame, small: DataFrame, on: list[str], salts: int) -> DataFrame:
    """An inner join that deals each key's rows of ``big`` to ``salts`` tasks; ``small`` is repeated that often."""
    spread = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    dealt = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    return dealt.join(spread, [*on, "_salt"]).drop("_salt")
