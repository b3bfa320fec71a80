"""Breadth-first search: from one source, from both ends, from many sources; push, pull or the cheaper of both.

Graphs are pattern matrices ``(i, j)``: an edge from i to j.  Functions that need
a symmetric matrix say so.  A frontier is expanded by a join on its vertices; what
was seen is taken out by an anti-join; the action that counts a new frontier is
the round's only trip to the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.functions.semiring import Semiring, any_pair
from spgraph.iterate import Rounds
from spgraph.operators import blocks
from spgraph.operators.algebra import Sparse, matrix, vecmat, vector
from spgraph.storage import materialize

#: A frontier is pulled to once its edges outweigh those of the unseen vertices this many times.
PULL_ALPHA = 1.0


def step(frontier: Sparse, seen: Sparse, a: Sparse, sr: Semiring = any_pair) -> Sparse:
    """Vertices one edge away from the frontier that were not seen: a product under the complemented mask of what was seen."""
    if sr.pattern:
        return vecmat(frontier, a, sr, mask=seen, complement=True)
    return vecmat(vector(frontier.with_values()), matrix(a.with_values()), sr, mask=seen, complement=True)


def degrees(edges: DataFrame) -> DataFrame:
    return edges.groupBy("i").agg(F.count("*").alias("degree"))


def bfs(edges: DataFrame, sources: DataFrame, max_level: int | None = None, direction: str = "push", sr: Semiring = any_pair, trace: list | None = None) -> DataFrame:
    """``(i, level)`` of all vertices within reach of ``sources`` (``(i)``), sources at 0.

    ``direction`` is ``push`` (join the frontier to its edges), ``pull`` (unseen
    vertices look for a neighbour in the frontier; needs a symmetric matrix or the
    transposed one's edges in ``edges``) or ``auto`` (the one with fewer edges to
    read, by the sums of degrees that the round's action returns anyway).
    """
    if direction not in ("push", "pull", "auto"):
        raise ValueError("direction must be push, pull or auto")
    spark, level = edges.sparkSession, 0
    rounds = Rounds(spark, "levels")
    a = matrix(edges.select("i", "j"))
    frontier = rounds.add(sources.select("i").where("i is not null").distinct().withColumn("level", F.lit(0)))
    degree, out_edges, seen_edges, total = None, 0, 0, 0
    if direction != "push":
        degree = materialize(degrees(edges), "degree")
        known = materialize(edges.select("i").unionByName(edges.select(F.col("j").alias("i"))).distinct(), "vertices")
        total = degree.agg(F.sum("degree")).first()[0] or 0
        out_edges = seen_edges = frontier.join(degree, "i").agg(F.sum("degree")).first()[0] or 0
    while max_level is None or level < max_level:
        level += 1
        seen = rounds.whole()
        how = direction
        if direction == "auto":
            how = "pull" if out_edges * PULL_ALPHA > total - seen_edges else "push"
        if how == "push":
            new = step(vector(frontier.select("i")), vector(seen.select("i")), a, sr).df.select("i")
        else:
            unseen = known.join(seen, "i", "left_anti")
            meets = edges.select(F.col("j").alias("i"), F.col("i").alias("_from")).join(unseen, "i", "left_semi")
            new = meets.join(frontier.select(F.col("i").alias("_from")), "_from", "left_semi").select("i").distinct()
        frontier = rounds.add(new.withColumn("level", F.lit(level)))
        if direction == "push":
            found = frontier.count()
        else:
            got = frontier.join(degree, "i", "left").agg(F.count("*").alias("n"), F.sum("degree").alias("d")).first()
            found, out_edges = got.n, got.d or 0
            seen_edges += out_edges
        if trace is not None:
            trace.append({"level": level, "direction": how, "frontier": found})
        if found == 0:
            break
    return rounds.whole()


def push(edges: DataFrame):
    """Expansion of a shell ``(pair, i)`` along stored edges."""
    edges = edges.select("i", "j")
    return lambda shell: shell.join(edges, "i").select("pair", F.col("j").alias("i")).distinct()


def bidirectional_pairs(edges: DataFrame | None, pairs: DataFrame, max_level: int | None = None, backward: DataFrame | None = None, expand=None, trace: list | None = None) -> DataFrame:
    """``(pair, v1, v2)`` to ``(pair, v1, v2, hops)``: fewest edges from v1 to v2, -1 without a path, 0 for equal ends.

    All pairs advance together, keyed by pair.  Each round moves the first side,
    looks for a meeting with the second side's present shell (an odd length), then
    moves the second side and looks again (an even length).  A pair leaves as soon
    as it has met or one of its shells is empty.  ``backward`` are the edges of the
    second side, by default ``edges`` as they are (a symmetric graph); ``expand``
    replaces both by a function of a shell.
    """
    ahead = expand or push(edges)
    behind = expand or push(edges if backward is None else backward)
    spark, level = pairs.sparkSession, 0
    known = pairs.select("pair", "v1", "v2")
    live = known.where("v1 <> v2")
    first, second, found = (Rounds(spark, n) for n in ("first", "second", "found"))
    one = first.add(live.select("pair", F.col("v1").alias("i")))
    two = second.add(live.select("pair", F.col("v2").alias("i")))
    found.add(known.where("v1 = v2").select("pair", F.lit(0).alias("hops")))
    while max_level is None or 2 * level < max_level:
        level += 1
        one = first.add(ahead(one).join(first.whole(), ["pair", "i"], "left_anti"))
        odd = found.add(one.join(two, ["pair", "i"], "left_semi").select("pair").distinct().withColumn("hops", F.lit(2 * level - 1)))
        # The second side moves only for pairs that have not met.
        two = second.add(behind(two.join(odd, "pair", "left_anti")).join(second.whole(), ["pair", "i"], "left_anti"))
        even = found.add(one.join(two, ["pair", "i"], "left_semi").select("pair").distinct().withColumn("hops", F.lit(2 * level)))
        met = odd.unionByName(even)
        going = materialize(one.select("pair").distinct().join(two.select("pair").distinct(), "pair", "left_semi").join(met, "pair", "left_anti"), "going")
        n = going.count()
        if trace is not None:
            trace.append({"level": level, "pairs": n, "shells": one.count() + two.count()})
        if n == 0:
            break
        one, two = one.join(going, "pair", "left_semi"), two.join(going, "pair", "left_semi")
    limit = F.lit(max_level) if max_level is not None else F.col("hops")
    return materialize(known.join(found.whole(), "pair", "left").select("pair", "v1", "v2", F.when(F.col("hops") <= limit, F.col("hops")).otherwise(-1).alias("hops")), "hops")


def bidirectional(edges: DataFrame, v1: int, v2: int, max_level: int | None = None, directed: bool = False, trace: list | None = None) -> int:
    """Fewest edges between two vertices, -1 without a path."""
    pairs = edges.sparkSession.createDataFrame([(0, v1, v2)], "pair int, v1 long, v2 long")
    backward = edges.select(F.col("j").alias("i"), F.col("i").alias("j")) if directed else None
    return bidirectional_pairs(edges, pairs, max_level, backward, trace=trace).first().hops


def msbfs(edges: DataFrame, sources: DataFrame, max_level: int | None = None, sr: Semiring = any_pair, orient: str = "rows", trace: list | None = None) -> DataFrame:
    """``(src, i, level)``: Boolean search from every source at once.

    ``rows`` multiplies a frontier with a row for each source by the matrix (along
    the edges), ``columns`` the matrix by a frontier with a column for each source
    (against them); on a symmetric matrix they are the same.  Without a bound the
    components that fit a task are searched as whole blocks of the matrix
    (:mod:`spgraph.operators.blocks`), when the result is read; the others, bounded
    searches and other semirings by rounds.
    """
    if orient not in ("rows", "columns"):
        raise ValueError("orient must be rows or columns")
    edges = edges.select("i", "j") if orient == "rows" else edges.select(F.col("j").alias("i"), F.col("i").alias("j"))
    if max_level is not None or not sr.pattern or not blocks.fits(edges, sources.select("i")):
        return _by_rounds(edges, sources, max_level, sr, trace)
    tasks, alone, rest = blocks.split(edges, sources, 1)
    found = blocks.searched(tasks, blocks.boolean_levels, "src long, i long, level int")
    found = found.unionByName(alone.select(F.col("i").alias("src"), "i", F.lit(0).alias("level")))
    rounds: list[dict] = []
    if rest is not None:
        found = found.unionByName(_by_rounds(*rest, None, sr, rounds))
    if trace is not None:
        blocks.traced(trace, blocks.sums(tasks, False), "frontier", rounds)
    return found


def msbfs_sums(edges: DataFrame, sources: DataFrame, trace: list | None = None, parts: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """``(i, reach, dist_sum)`` of :func:`msbfs`: sources that reach i and the sum of their levels, added up where they are found; ``parts`` as in :func:`blocks.split`."""
    if not blocks.fits(edges.select("i", "j"), sources.select("i")):
        return _sums(msbfs(edges, sources, trace=trace))
    tasks, alone, rest = blocks.split(edges.select("i", "j"), sources, 1, parts)
    found = materialize(blocks.sums(tasks, False), "sums")
    parts = found.select("i", "reach", "dist_sum").unionByName(alone.select("i", F.lit(1).cast("long").alias("reach"), F.lit(0).cast("long").alias("dist_sum")))
    rounds: list[dict] = []
    if rest is not None:
        parts = parts.unionByName(_sums(_by_rounds(*rest, None, any_pair, rounds)))
    if trace is not None:
        blocks.traced(trace, found, "frontier", rounds)
    added = parts.groupBy("i").agg(F.sum("reach").alias("reach"), F.sum("dist_sum").alias("dist_sum"))
    return added.where("reach > 0")  # a vertex may be out of reach of all sources of its component


def _sums(levels: DataFrame) -> DataFrame:
    return levels.groupBy("i").agg(F.count("*").alias("reach"), F.sum("level").cast("long").alias("dist_sum"))


def _by_rounds(edges: DataFrame, sources: DataFrame, max_level: int | None, sr: Semiring, trace: list | None) -> DataFrame:
    """:func:`msbfs` along ``edges`` by joins, a round a level."""
    level, rounds = 0, Rounds(edges.sparkSession, "msbfs")
    frontier = rounds.add(sources.select("i").where("i is not null").distinct().select(F.col("i").alias("src"), "i", F.lit(0).alias("level")))
    while max_level is None or level < max_level:
        level += 1
        moved = frontier.join(edges, "i").select("src", F.col("j").alias("i"))
        if not sr.pattern:
            # Values of Boolean frontiers and edges are all true; another semiring may look at either.
            moved = moved.withColumn("x", sr.multiply(F.lit(True), F.lit(True))).groupBy("src", "i").agg(sr.add(F.col("x")).alias("x")).where("x")
        new = moved.select("src", "i").distinct().join(rounds.whole(), ["src", "i"], "left_anti")
        frontier = rounds.add(new.withColumn("level", F.lit(level)))
        found = frontier.count()
        if trace is not None:
            trace.append({"level": level, "frontier": found})
        if found == 0:
            break
    return rounds.whole()
