"""Searches from many sources, component by component.

No path leaves a component, so a matrix whose rows are ordered by component is
block-diagonal, and a source concerns its own block only.  A task takes one block,
or many small ones, with a share of its sources, and runs all levels of them in
memory: nothing is exchanged between levels, and 64 sources of one word lie in one
component.  A block with more than :data:`EDGES` edges doesn't go to a task; it is
left to the caller's rounds, which hold no block in memory.

Edges of a block are sent once for each share of its sources, at most
:data:`COPIES` times; within a task so many sources are searched at once that
its arrays stay small.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.components import hook_shortcut, in_tasks
from spgraph.storage import materialize

#: Edges of a block that a task holds at most (16 bytes each).
EDGES = 4_000_000
#: Steps (an edge and a source, or an edge and a word of 64) that are worth a task of their own, and tasks of a block at most.
WORK, COPIES = 1 << 26, 64
#: Cells (a vertex and a source or a word) that are searched at once.
CELLS = 1 << 20
#: Edges into a vertex that are taken together with those of the other vertices.
SLOTS = 64
#: Blocks of fewer edges are dealt to common tasks, and searched together up to that many edges.
SMALL = 2048
SUMS = "i long, reach long, dist_sum long, counts array<long>, words array<long>"


def fits(*frames: DataFrame) -> bool:
    """Whether all columns are whole numbers, as the tasks' arrays want them."""
    return all(f.dataType.simpleString() in ("bigint", "int", "smallint", "tinyint") for df in frames for f in df.schema)


def parted(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Edges without loops and nulls, and the component ``(v, comp)`` of each vertex, both written: what all searches of a graph share."""
    edges = materialize(edges.where("i is not null and j is not null and i <> j").select(F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j")), "edges")
    # A graph that fits a task, as a block must, is split in one; no rounds are needed.
    found = in_tasks(edges.withColumn("all", F.lit(0)), "all").select("v", "comp") if edges.count() <= EDGES else hook_shortcut(edges)
    return edges, materialize(found, "blocks")


def split(edges: DataFrame, sources: DataFrame, lanes: int, parts: tuple[DataFrame, DataFrame] | None = None) -> tuple[DataFrame, DataFrame, tuple[DataFrame, DataFrame] | None]:
    """``(tasks, alone, rest)``: rows for :func:`searched`, sources without edges ``(i)``, and edges and sources of blocks that are too large, if any.

    ``lanes`` is the number of sources that one step serves; ``parts`` is :func:`parted` of the edges where it is there already.
    """
    edges, comps = parts or parted(edges)
    sources = sources.where("i is not null").select(F.col("i").cast("long").alias("i")).distinct()
    placed = materialize(sources.join(comps, sources["i"] == comps["v"], "left").select("i", "comp"), "sources")
    own = edges.join(comps, edges["i"] == comps["v"]).select("comp", "i", "j")
    asked = placed.where("comp is not null").groupBy("comp").agg(F.count("*").alias("s"))
    sizes = materialize(own.groupBy("comp").agg(F.count("*").alias("m")).join(asked, "comp"), "sizes")
    shares = F.least(F.lit(COPIES), F.ceil(F.col("m") * F.ceil(F.col("s") / lanes) / WORK)).cast("int")
    partitions = int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    total = sizes.where(F.col("m") < SMALL).agg(F.sum("m")).head()[0] or 0
    bins = max(partitions, total // (64 * SMALL))
    small = sizes.where(F.col("m") <= EDGES).select("comp", "m", F.when(F.col("m") < SMALL, 1).otherwise(shares).alias("shares"))
    task = F.when(F.col("m") < SMALL, F.pmod(F.xxhash64("comp"), F.lit(bins))).otherwise(F.xxhash64("comp", "share"))
    each = F.explode(F.sequence(F.lit(0), F.col("shares") - 1)).alias("share")
    sent = own.join(small, "comp").select("comp", "m", "i", "j", each)
    asks = placed.join(small, "comp").select("comp", "m", "i", F.lit(None).cast("long").alias("j"), F.pmod(F.xxhash64("i", F.lit(7)), F.col("shares")).cast("int").alias("share"))
    rows = sent.unionByName(asks).select(task.alias("task"), "comp", "i", "j")
    tasks = rows.repartition(partitions, "task").sortWithinPartitions("task", "comp")
    big = sizes.where(F.col("m") > EDGES).select("comp")
    rest = (own.join(big, "comp", "left_semi").select("i", "j"), placed.join(big, "comp", "left_semi").select("i")) if big.head(1) else None
    return tasks, placed.where("comp is null").select("i"), rest


def _blocks(batches) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """``(i, j, sources)`` of each block, or of several small ones, in the rows of :func:`split`."""
    held, key = [], None

    def out():
        rows = pa.Table.from_batches(held)
        comp, i, j = rows["comp"].to_numpy(), rows["i"].to_numpy(), rows["j"]
        edge = j.is_valid().to_numpy()
        j = j.fill_null(0).to_numpy()
        heads = np.flatnonzero(np.r_[True, comp[1:] != comp[:-1]])
        ends = np.r_[heads[1:], comp.size]
        at = 0
        while at < heads.size:
            to = max(at + 1, int(np.searchsorted(ends, heads[at] + SMALL, side="right")))
            part = slice(heads[at], ends[to - 1])
            yield i[part][edge[part]], j[part][edge[part]], i[part][~edge[part]]
            at = to

    for batch in batches:
        keys = batch.column(0).to_numpy()
        cuts = np.r_[0, np.flatnonzero(keys[1:] != keys[:-1]) + 1, keys.size]
        for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            if a == b:
                continue
            if held and keys[a] != key:
                yield from out()
                held.clear()
            key = keys[a]
            held.append(batch.slice(a, b - a))
    if held:
        yield from out()


def _local(i: np.ndarray, j: np.ndarray, sources: np.ndarray) -> tuple[np.ndarray, ...]:
    """The vertices, those with most edges into them first, and edges and sources by their places."""
    ids = np.unique(np.concatenate([i, j, sources]))
    into = np.searchsorted(ids, j)
    order = np.argsort(-np.bincount(into, minlength=ids.size), kind="stable")
    place = np.empty(ids.size, np.int64)
    place[order] = np.arange(ids.size)
    return ids[order], place[np.searchsorted(ids, i)], place[into], place[np.searchsorted(ids, sources)]


def _pull(n: int, at: np.ndarray, to: np.ndarray) -> Callable[[np.ndarray, np.ndarray], None]:
    """``step(front, out)``: ``out`` becomes the bitwise or of the ``front`` rows over the edges into each vertex of :func:`_local`.

    The k-th edges into all vertices that have so many are taken at once, whole rows
    at a time; what a vertex has beyond :data:`SLOTS` is reduced for that vertex alone.
    """
    at = at[np.argsort(to, kind="stable")]
    degree = np.bincount(to, minlength=n)  # falling
    heads = np.cumsum(degree) - degree
    most = int(degree[0]) if n else 0
    slots = []
    for k in range(min(most, SLOTS)):
        some = int(np.searchsorted(-degree, -k))  # vertices of more than k edges
        slots.append((some, at[heads[:some] + k]))
    hubs = [at[heads[v] + SLOTS : heads[v] + degree[v]] for v in range(int(np.searchsorted(-degree, -SLOTS)))]

    def step(front: np.ndarray, out: np.ndarray) -> None:
        out[slots[0][0] if slots else 0 :] = 0
        for k, (some, near) in enumerate(slots):
            if k:
                out[:some] |= front[near]
            else:
                np.take(front, near, axis=0, out=out[:some], mode="clip")
        for v, near in enumerate(hubs):
            for k in range(0, near.size, n):
                out[v] |= np.bitwise_or.reduce(front[near[k : k + n]], axis=0)

    return step


def _table(ids: np.ndarray, reach: np.ndarray, dist: np.ndarray, counts: list[np.ndarray], words: list[np.ndarray]) -> pa.RecordBatch:
    lists = [pa.ListArray.from_arrays(pa.array(np.arange(ids.size + 1, dtype=np.int32) * len(x)), pa.array(np.stack(x, axis=1).ravel() if x else np.zeros(0, np.int64))) for x in (counts, words)]
    return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(reach), pa.array(dist), *lists], names=["i", "reach", "dist_sum", "counts", "words"])


def _add(total: list[np.ndarray], level: int, more: np.ndarray) -> None:
    if level > len(total):
        total.append(np.zeros_like(more))
    total[level - 1] += more


def bit_sums(i: np.ndarray, j: np.ndarray, sources: np.ndarray, block_words: int | None) -> pa.RecordBatch:
    """Rows of :data:`SUMS`: a word of 64 sources, by their ids, a step, a level being a bitwise or over the edges into each vertex."""
    ids, at, to, start = _local(i, j, np.sort(sources))
    step = _pull(ids.size, at, to)
    width = max(1, CELLS // max(ids.size, 1))
    width = 64 * min(width, block_words or width)
    reach, dist, counts, words = np.zeros(ids.size, np.int64), np.zeros(ids.size, np.int64), [], []
    for k in range(0, start.size, width):
        first = start[k : k + width]
        number = np.arange(first.size)
        seen = np.zeros((ids.size, (first.size + 63) // 64), np.uint64)
        seen[first, number // 64] = np.uint64(1) << (number % 64).astype(np.uint64)
        front, fresh, level = seen.copy(), np.empty_like(seen), 0
        while at.size:
            level += 1
            step(front, fresh)
            np.bitwise_and(fresh, ~seen, out=fresh)
            n = np.bitwise_count(fresh).sum(axis=1, dtype=np.int64)
            if not n.any():
                break
            seen |= fresh
            front, fresh = fresh, front
            _add(counts, level, n)
            _add(words, level, np.count_nonzero(front, axis=1))
            dist += level * n
        reach += np.bitwise_count(seen).sum(axis=1, dtype=np.int64)
    return _table(ids, reach, dist, counts, words)


def _boolean(ids: np.ndarray, at: np.ndarray, to: np.ndarray, start: np.ndarray, each: Callable) -> Iterator[np.ndarray]:
    """Some sources after the other, by a truth value of each vertex and source; ``each(level, shape, cells, n)`` gets what a level adds.

    ``cells`` are the new places in an array of ``shape`` (vertices, sources), or all
    its truth values, and ``n`` their number by vertex.  A frontier of few edges is
    pushed along them, another one is pulled into all vertices.
    """
    pull = _pull(ids.size, at, to)
    degree = np.bincount(at, minlength=ids.size)
    heads = np.cumsum(degree) - degree
    near = to[np.argsort(at, kind="stable")]
    bits = min(max(1, CELLS // max(ids.size, 1)).bit_length() - 1, (max(start.size, 1) - 1).bit_length())
    width = 1 << bits
    word = np.dtype(f"u{min(width, 8)}")
    for k in range(0, start.size, width):
        first = start[k : k + width]
        seen = np.zeros((ids.size, width), np.uint8)
        fresh, other = np.zeros_like(seen), np.empty_like(seen)
        last = np.empty(seen.size, np.int32)
        cells, n, level = (first << bits) + np.arange(first.size), np.bincount(first, minlength=ids.size), 0
        seen.ravel()[cells] = 1
        while True:
            each(level, seen.shape, fresh if cells is None else cells, n)
            visits = int(n @ degree)
            if not visits:
                break
            level += 1
            if visits <= CELLS and visits * 16 <= at.size * width:
                if cells is None:
                    cells = np.flatnonzero(fresh)
                v = cells >> bits
                d = degree[v]
                ends = np.cumsum(d)
                cells = (near[np.repeat(heads[v] - ends + d, d) + np.arange(visits)] << bits) + np.repeat(cells & (width - 1), d)
                cells = cells[seen.ravel()[cells] == 0]
                place = np.arange(cells.size, dtype=np.int32)
                last[cells] = place  # of equal cells the last one stays
                cells = cells[last[cells] == place]
                seen.ravel()[cells] = 1
                n = np.bincount(cells >> bits, minlength=ids.size)
            else:
                if cells is not None:
                    fresh[:] = 0
                    fresh.ravel()[cells] = 1
                    cells = None
                pull(fresh.view(word), other.view(word))
                other &= ~seen
                seen |= other
                fresh, other = other, fresh
                n = np.bitwise_count(fresh.view(word)).sum(axis=1, dtype=np.int64)
        yield first


def boolean_sums(i: np.ndarray, j: np.ndarray, sources: np.ndarray) -> pa.RecordBatch:
    """Rows of :data:`SUMS` by a Boolean frontier of each source; ``words`` are its cells."""
    ids, at, to, start = _local(i, j, sources)
    reach, dist, counts = np.zeros(ids.size, np.int64), np.zeros(ids.size, np.int64), []

    def each(level, shape, cells, n):
        np.add(reach, n, out=reach)
        np.add(dist, level * n, out=dist)
        if level and n.any():
            _add(counts, level, n)

    for _ in _boolean(ids, at, to, start, each):
        pass
    return _table(ids, reach, dist, counts, counts)


def boolean_levels(i: np.ndarray, j: np.ndarray, sources: np.ndarray) -> Iterator[pa.RecordBatch]:
    """``(src, i, level)`` by a Boolean frontier of each source; rows of a vertex follow each other, which packs them well."""
    ids, at, to, start = _local(i, j, sources)
    held = []

    def each(level, shape, cells, n):
        if not level:
            held[:] = [np.full(shape, -1, np.int32)]
        if cells.ndim == 1:
            held[0].ravel()[cells] = level
        else:
            np.copyto(held[0], level, where=cells.view(bool))

    for first in _boolean(ids, at, to, start, each):
        levels = held[0]
        v, src = np.nonzero(levels >= 0)
        for a in range(0, src.size, 1 << 18):
            s, w = src[a : a + (1 << 18)], v[a : a + (1 << 18)]
            yield pa.RecordBatch.from_arrays([pa.array(ids[first[s]]), pa.array(ids[w]), pa.array(levels[w, s])], names=["src", "i", "level"])


def searched(tasks: DataFrame, of: Callable, schema: str) -> DataFrame:
    """``of(i, j, sources)``, a batch or several, for every block in ``tasks``."""

    def run(batches):
        for block in _blocks(batches):
            found = of(*block)
            yield from (found,) if isinstance(found, pa.RecordBatch) else found

    return tasks.mapInArrow(run, schema)


def sums(tasks: DataFrame, bits: bool, block_words: int | None = None) -> DataFrame:
    """:data:`SUMS` for every vertex of the blocks, a row for each share of its sources: sources that reach it, the sum of their distances, and by level from 1 on how many are new and in how many words."""
    return searched(tasks, (lambda i, j, s: bit_sums(i, j, s, block_words)) if bits else boolean_sums, SUMS)


def traced(trace: list, found: DataFrame, name: str, more: list[dict] = ()) -> None:
    """Append to ``trace`` what each level of ``found`` (:data:`SUMS`) and of ``more``, a trace of rounds, took, and the empty level that ends a search."""
    work = {r.pos + 1: r.n for r in found.select(F.posexplode("words").alias("pos", "n")).groupBy("pos").agg(F.sum("n").alias("n")).where("n > 0").collect()}  # a row a level
    for r in more:
        work[r["level"]] = work.get(r["level"], 0) + r[name]
    work = {level: n for level, n in work.items() if n}
    trace.extend({"level": level, name: work.get(level, 0)} for level in range(1, max(work, default=0) + 2))
