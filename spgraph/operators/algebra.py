"""Sparse matrices and vectors as DataFrames, and the operations on them.

A matrix is ``(i, j, x)`` with unique ``(i, j)``, a vector ``(i, x)`` with unique
``i``; a pattern matrix or vector has no ``x``, every stored entry being true.
Masks become semi-joins, complemented masks anti-joins, products an equi-join and
an aggregate that combines before its shuffle.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spgraph.functions.semiring import BINARY, MONOIDS, SELECT, UNARY, Semiring

TRUE = F.lit  # a stored entry of a pattern


@dataclass(frozen=True)
class Sparse:
    """A matrix (``at`` = i, j) or vector (``at`` = i) over ``df``; ``shape`` may be unknown."""

    df: DataFrame
    at: tuple[str, ...]
    shape: tuple[int, ...] | None = None

    @property
    def pattern(self) -> bool:
        return "x" not in self.df.columns

    def value(self, name: str = "x") -> Column:
        return F.lit(True) if self.pattern else F.col(name)

    def with_values(self) -> DataFrame:
        return self.df.withColumn("x", F.lit(True)) if self.pattern else self.df

    def to_pattern(self) -> Sparse:
        return replace(self, df=self.df.select(*self.at))

    def of(self, df: DataFrame) -> Sparse:
        return replace(self, df=df)


def matrix(df: DataFrame, shape: tuple[int, int] | None = None) -> Sparse:
    return Sparse(df, ("i", "j"), shape)


def vector(df: DataFrame, size: int | None = None) -> Sparse:
    return Sparse(df, ("i",), None if size is None else (size,))


# Writing under a mask -------------------------------------------------------------------------


def keep(out: Sparse, mask: Sparse | None, complement: bool = False, structural: bool = True) -> Sparse:
    """Entries of ``out`` at the mask's entries, or outside them; a valued mask ignores stored zeros."""
    if mask is None:
        return out
    entries = mask.df
    if not structural and not mask.pattern:
        truth = F.col("x") if dict(mask.df.dtypes)["x"] == "boolean" else F.col("x") != 0
        entries = entries.where(truth)
    return out.of(out.df.join(entries.select(*mask.at), list(out.at), "left_anti" if complement else "left_semi"))


def write(old: Sparse, new: Sparse, mask: Sparse | None = None, complement: bool = False, structural: bool = True, accum: str | None = None, replace_: bool = False) -> Sparse:
    """``old`` after a masked write of ``new``: in the mask's place new entries stand (combined with old ones by ``accum``), outside it old ones stay unless ``replace_``."""
    inside = keep(new, mask, complement, structural)
    if accum is not None:
        inside = union(keep(old, mask, complement, structural), inside, accum)
    if mask is None or replace_:
        return inside
    outside = keep(old, mask, not complement, structural)
    return old.of(outside.df.unionByName(inside.df))


def assign_scalar(old: Sparse, mask: Sparse, value, structural: bool = True) -> Sparse:
    """All entries under the mask become ``value``."""
    kind = dict(old.df.dtypes)["x"]
    return write(old, mask.of(mask.df.select(*mask.at).withColumn("x", F.lit(value).cast(kind))), mask, structural=structural)


# Products -------------------------------------------------------------------------------------


def _product(left: DataFrame, right: DataFrame, key: str, out: tuple[str, ...], sr: Semiring, mask: Sparse | None, complement: bool) -> DataFrame:
    if sr.pattern and left.columns == [key]:
        joined = right.join(left, key, "left_semi")  # a pattern is the same however often it is met
    else:
        joined = left.join(right, key)
    if mask is not None and not complement:
        # Only products that the mask lets through are aggregated.
        joined = joined.join(mask.df.select(*mask.at), list(out), "left_semi")
    if sr.pattern:
        made = joined.select(*out).distinct()
    else:
        made = joined.groupBy(*out).agg(sr.add(sr.multiply(F.col("_x"), F.col("_y"))).alias("x"))
    if mask is not None and complement:
        made = made.join(mask.df.select(*mask.at), list(out), "left_anti")
    return made


def _side(m: Sparse, names: dict[str, str], value: str, sr: Semiring) -> DataFrame:
    columns = [F.col(a).alias(names[a]) for a in m.at]
    return m.df.select(*columns) if sr.pattern else m.df.select(*columns, m.value().alias(value))


def matmul(a: Sparse, b: Sparse, sr: Semiring, mask: Sparse | None = None, complement: bool = False, accum: tuple[Sparse, str] | None = None) -> Sparse:
    """Matrix times matrix over a semiring."""
    made = _product(_side(a, {"i": "i", "j": "_k"}, "_x", sr), _side(b, {"i": "_k", "j": "j"}, "_y", sr), "_k", ("i", "j"), sr, mask, complement)
    shape = (a.shape[0], b.shape[1]) if a.shape and b.shape else None
    out = Sparse(made, ("i", "j"), shape)
    return union(accum[0], out, accum[1]) if accum else out


def vecmat(u: Sparse, a: Sparse, sr: Semiring, mask: Sparse | None = None, complement: bool = False) -> Sparse:
    """Row vector times matrix: push along edges."""
    made = _product(_side(u, {"i": "_k"}, "_x", sr), _side(a, {"i": "_k", "j": "i"}, "_y", sr), "_k", ("i",), sr, mask, complement)
    return vector(made)


def matvec(a: Sparse, u: Sparse, sr: Semiring, mask: Sparse | None = None, complement: bool = False) -> Sparse:
    """Matrix times column vector: pull against edges."""
    made = _product(_side(a, {"i": "i", "j": "_k"}, "_x", sr), _side(u, {"i": "_k"}, "_y", sr), "_k", ("i",), sr, mask, complement)
    return vector(made)


# Element-wise ---------------------------------------------------------------------------------


def union(a: Sparse, b: Sparse, op: str) -> Sparse:
    """Entries of either; where both have one, ``op`` combines them."""
    if op in ("plus", "min", "max", "lor", "bor", "any"):
        both = a.with_values().unionByName(b.with_values())
        return a.of(both.groupBy(*a.at).agg(MONOIDS[op](F.col("x")).alias("x")))
    left, right = a.with_values().withColumnRenamed("x", "_x"), b.with_values().withColumnRenamed("x", "_y")
    joined = left.join(right, list(a.at), "full_outer")
    made = F.when(F.col("_x").isNull(), F.col("_y")).when(F.col("_y").isNull(), F.col("_x")).otherwise(BINARY[op](F.col("_x"), F.col("_y")))
    return a.of(joined.select(*a.at, made.alias("x")))


def intersect(a: Sparse, b: Sparse, op: str) -> Sparse:
    """Entries that both have, combined by ``op``."""
    left, right = a.with_values().withColumnRenamed("x", "_x"), b.with_values().withColumnRenamed("x", "_y")
    return a.of(left.join(right, list(a.at)).select(*a.at, BINARY[op](F.col("_x"), F.col("_y")).alias("x")))


# Parts ----------------------------------------------------------------------------------------


def submatrix(a: Sparse, rows: Sparse, columns: Sparse, relabel: bool = False) -> Sparse:
    """Entries whose row and column are listed; ``relabel`` renumbers both lists from 0."""
    r, c = rows.df.select(F.col("i")), columns.df.select(F.col("i").alias("j"))
    out = a.df.join(r, "i", "left_semi").join(c, "j", "left_semi").select(*a.df.columns)
    if not relabel:
        return a.of(out)
    from spgraph.relabel import dense_ids, encode

    return a.of(encode(out, dense_ids(rows.df, "i"), dense_ids(columns.df, "i")))


def column(a: Sparse, j) -> Sparse:
    return vector(a.df.where(F.col("j") == F.lit(j)).drop("j"))


def row(a: Sparse, i) -> Sparse:
    return vector(a.df.where(F.col("i") == F.lit(i)).drop("i").withColumnRenamed("j", "i"))


def subvector(u: Sparse, indexes: Sparse) -> Sparse:
    return u.of(u.df.join(indexes.df.select("i"), "i", "left_semi"))


def element(a: Sparse, *at):
    """The value of one entry, None where none is stored."""
    found = a.df
    for name, k in zip(a.at, at, strict=True):
        found = found.where(F.col(name) == F.lit(k))
    got = found.select(a.value().alias("x")).first()
    return None if got is None else got.x


# Values ---------------------------------------------------------------------------------------


def apply(a: Sparse, f: str, *more) -> Sparse:
    """``f`` of every stored value; ``more`` makes it a binary operator with a constant on the right."""
    made = BINARY[f](a.value(), F.lit(more[0])) if more else UNARY[f](a.value())
    return a.of(a.df.select(*a.at, made.alias("x")))


def select(a: Sparse, predicate: str, k=None) -> Sparse:
    j = F.col("j") if "j" in a.at else None
    return a.of(a.df.where(SELECT[predicate](F.col("i"), j, a.value(), k)))


def reduce_rows(a: Sparse, monoid: str) -> Sparse:
    return vector(a.df.groupBy("i").agg(MONOIDS[monoid](a.value()).alias("x")))


def reduce_cols(a: Sparse, monoid: str) -> Sparse:
    return vector(a.df.groupBy(F.col("j").alias("i")).agg(MONOIDS[monoid](a.value()).alias("x")))


def reduce_all(a: Sparse, monoid: str) -> DataFrame:
    """One row ``(x)``."""
    return a.df.agg(MONOIDS[monoid](a.value()).alias("x"))


def transpose(a: Sparse) -> Sparse:
    rest = [c for c in a.df.columns if c not in a.at]
    return Sparse(a.df.select(F.col("j").alias("i"), F.col("i").alias("j"), *rest), a.at, a.shape and (a.shape[1], a.shape[0]))


# Making ---------------------------------------------------------------------------------------


def build_matrix(tuples: DataFrame, dup: str = "plus") -> Sparse:
    """From ``(i, j, x)`` tuples; repeats of a place are combined by a monoid."""
    return matrix(tuples.groupBy("i", "j").agg(MONOIDS[dup](F.col("x")).alias("x")))


def build_vector(tuples: DataFrame, dup: str = "plus") -> Sparse:
    return vector(tuples.groupBy("i").agg(MONOIDS[dup](F.col("x")).alias("x")))


def build_local(spark: SparkSession, tuples: Iterable[tuple], kind: str = "long", dup: str = "plus") -> Sparse:
    """A small matrix or vector from Python tuples."""
    rows = list(tuples)
    wide = len(rows[0]) == 3 if rows else True
    df = spark.createDataFrame(rows, f"i long, {'j long, ' * wide}x {kind}")
    return build_matrix(df, dup) if wide else build_vector(df, dup)


def tuples(a: Sparse) -> DataFrame:
    return a.with_values().select(*a.at, "x")


def diagonal(indexes: Sparse, n: int | None = None) -> Sparse:
    return Sparse(indexes.df.select(F.col("i"), F.col("i").alias("j")), ("i", "j"), None if n is None else (n, n))
