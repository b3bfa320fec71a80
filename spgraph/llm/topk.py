"""Exact top-k inner products by Fagin's threshold algorithm.

Vectors are cut into blocks and so are queries; a block pair is one task of
bounded size.  A block keeps one list per dimension, sorted by value.  A query
walks the lists of its non-zero dimensions from the end that its sign favours, in
lock-step and in strides that double; vectors met for the first time are scored in
full.  What no list has shown yet scores at most the sum of the query's
components times the values last read, and the walk ends once that bound lies
below the k-th score (below, not at it: an equal score with a smaller id wins).
The k best of every block are then merged.

Null vectors and vectors with null or non-finite components take no part;
shorter vectors are taken as if filled up with zeros; repeated rows of a vector
are candidates each, rows that share a query's id are its own; a repeated query
id asks once, with its first vector in order; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spgraph.storage import materialize

BLOCK, QUERY_BLOCK = 8192, 4096
#: Rows read from each list in a walk's first step; every further step reads twice as many.
STRIDE = 4


def quantized(vectors: DataFrame, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """``(vec_id, v)``: floor(scale * x) of each component, of the rows that take part."""
    wide = F.transform(vector_col, lambda x: x.cast("double"))
    rows = vectors.where(F.col(id_col).isNotNull() & F.col(vector_col).isNotNull()).select(F.col(id_col).alias("vec_id"), wide.alias("x"))
    sound = F.forall("x", lambda x: F.coalesce(~F.isnan(x) & (F.abs(x) < F.lit(math.inf)), F.lit(False)))
    return rows.where(sound).select("vec_id", F.transform("x", lambda x: F.floor(x * scale).cast("long")).alias("v"))


class Lists:
    """The sorted lists of one block."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        by_id = np.argsort(ids, kind="stable")
        self.ids, self.whole = ids[by_id], vectors[by_id]
        self.up = np.argsort(self.whole, axis=0, kind="stable").astype(np.int32)
        self.values = np.take_along_axis(self.whole, self.up, axis=0)
        self.most = int(np.abs(self.whole).max(initial=0))
        self.as_float: dict = {}

    def floats(self, kind) -> np.ndarray:
        if kind not in self.as_float:
            self.as_float[kind] = self.whole.astype(kind)
        return self.as_float[kind]

    def top(self, own: int, query: np.ndarray, k: int, met_rows: list | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Ids and scores of the k best rows of the block, but for rows with the query's id; ``met_rows`` gets the number of rows scored."""
        n, reach = self.ids.size, int(np.abs(query).sum()) * self.most
        kind = np.float32 if reach < 1 << 24 else np.float64 if reach < 1 << 53 else np.int64  # whole numbers stay exact
        data, q = self.floats(kind), query.astype(kind)
        dims = np.flatnonzero(query)
        down = query[dims] > 0
        seen = self.ids == own
        best_s, best_r, depth, stride = np.zeros(0, np.int64), np.zeros(0, np.int64), 0, STRIDE
        if not dims.size:  # every score is zero: the smallest ids
            rows = np.flatnonzero(~seen)[:k]
            return self.ids[rows], np.zeros(rows.size, np.int64)
        while depth < n:
            to = min(n, depth + stride)
            met = np.zeros(n, bool)
            met[self.up[depth:to][:, dims[~down]].ravel()] = True
            met[self.up[n - to : n - depth][:, dims[down]].ravel()] = True
            met &= ~seen
            rows = np.flatnonzero(met)
            seen |= met
            scores = np.concatenate([best_s, (data[rows] @ q).astype(np.int64)])
            rows = np.concatenate([best_r, rows])
            if rows.size > k:
                edge = np.partition(scores, rows.size - k)[rows.size - k]
                keep = np.flatnonzero(scores >= edge)
                keep = keep[np.lexsort((rows[keep], -scores[keep]))][:k]  # rows are in the order of ids
                scores, rows = scores[keep], rows[keep]
            best_s, best_r, depth, stride = scores, rows, to, stride * 2
            last = np.where(down, self.values[n - to, dims], self.values[to - 1, dims])
            if best_s.size >= k and int(query[dims] @ last) < best_s.min():
                break
        if met_rows is not None:
            met_rows.append(int(seen.sum()))
        order = np.lexsort((best_r, -best_s))
        return self.ids[best_r[order]], best_s[order]


def _matrix(column: pa.ChunkedArray, width: int) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    lengths = flat.value_lengths().to_numpy(zero_copy_only=False)
    values = flat.flatten().to_numpy(zero_copy_only=False)
    if (lengths == width).all():
        return values.reshape(-1, width).astype(np.int64)
    out = np.zeros((len(flat), width), np.int64)
    out[np.arange(width)[None, :] < lengths[:, None]] = values
    return out


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5, block: int = BLOCK, query_block: int = QUERY_BLOCK) -> DataFrame:
    """``(query_id, rank, vec_id, score)`` for quantized ``vectors`` and ``queries`` (both ``(vec_id, v)``)."""
    size = vectors.agg(F.count("*").alias("n"), F.max(F.size("v")).alias("width")).head()
    asked = queries.agg(F.count("*").alias("n"), F.max(F.size("v")).alias("width")).head()
    n_blocks, n_asks, width = max(1, math.ceil(size.n / block)), max(1, math.ceil(asked.n / query_block)), max(1, size.width or 0, asked.width or 0)
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    once = queries.groupBy("vec_id").agg(F.min("v").alias("v"))
    left = once.withColumn("ask", F.pmod(F.xxhash64("vec_id", F.lit(1)), F.lit(n_asks)).cast("int")).withColumn("block", every(n_blocks))
    right = vectors.withColumn("block", F.pmod(F.xxhash64("vec_id", "v"), F.lit(n_blocks)).cast("int")).withColumn("ask", every(n_asks))
    kind = vectors.schema["vec_id"].dataType.simpleString()

    def search(asks: pa.Table, rows: pa.Table) -> pa.Table:
        out = ([], [], [])
        if asks.num_rows and rows.num_rows:
            lists = Lists(rows["vec_id"].to_numpy(), _matrix(rows["v"], width))
            for own, query in zip(asks["vec_id"].to_pylist(), _matrix(asks["v"], width), strict=True):
                ids, scores = lists.top(own, query, k)
                for column, part in zip(out, (np.full(ids.size, own), ids, scores), strict=True):
                    column.append(part)
        columns = [np.concatenate(c) if c else np.zeros(0, np.int64) for c in out]
        return pa.table({n: pa.array(c, asks.schema.field("vec_id").type if n != "score" else pa.int64()) for n, c in zip(("query_id", "vec_id", "score"), columns, strict=True)})

    found = left.groupBy("block", "ask").cogroup(right.groupBy("block", "ask")).applyInArrow(search, f"query_id {kind}, vec_id {kind}, score long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def search(vectors: DataFrame, scale: int = 256, k: int = 5, every: int = 50) -> DataFrame:
    """Top-k of each row whose id is divisible by ``every``, against all other rows."""
    ready = materialize(quantized(vectors, scale), "vectors")
    return top_k(ready, ready.where(F.col("vec_id") % every == 0), k)
