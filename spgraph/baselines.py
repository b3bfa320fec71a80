"""Baselines and alternatives that the workloads are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spgraph import workloads
from spgraph.functions.semiring import lor_land
from spgraph.operators import blocks, traverse
from spgraph.sources.worlds import Purchases
from spgraph.storage import materialize


def pairs_unidirectional(edges: DataFrame, pairs: DataFrame, trace: list | None = None) -> DataFrame:
    """``(pair, v1, v2, hops)`` by a search from each first end alone, to its whole depth."""
    levels = traverse.msbfs(edges, pairs.select(F.col("v1").alias("i")), trace=trace)
    found = levels.select(F.col("src").alias("v1"), F.col("i").alias("v2"), F.col("level").alias("hops"))
    return pairs.join(found, ["v1", "v2"], "left").select("pair", "v1", "v2", F.coalesce("hops", F.when(F.col("v1") == F.col("v2"), 0).otherwise(-1)).alias("hops"))


def pairs_full_radius(world: Purchases, k: int | None, h: int, place: int, trace: list | None = None) -> DataFrame:
    """Similar pairs by each local person's whole neighbourhood of h hops, without meeting vertices."""
    locals_ = materialize(workloads.people_of_place(world, place), "locals")
    near = traverse.msbfs(world.knows, locals_, max_level=h, trace=trace)
    pairs = near.where("src < i").join(locals_, "i", "left_semi").select(F.col("src").alias("p1"), F.col("i").alias("p2"))
    return workloads.topk(workloads.common_interests(world, materialize(pairs, "met")), [F.desc("common"), F.asc("p1"), F.asc("p2")], k)


def pairs_bidirectional(world: Purchases, k: int | None, h: int, place: int, trace: list | None = None) -> DataFrame:
    """Similar pairs by a bounded search from both ends of every candidate pair of local people.

    A shell depends on its end alone, so the pairs of an end share it and candidates
    are never listed: two people are a pair if the first one's shell of some round
    meets the second one's of that round or the one before.
    """
    locals_ = materialize(workloads.people_of_place(world, place), "locals")
    shells = materialize(traverse.msbfs(world.knows, locals_, max_level=h // 2 + h % 2, trace=trace), "shells")
    one = shells.select("i", F.col("src").alias("p1"), F.col("level").alias("l1"))
    two = shells.where(F.col("level") <= h // 2).select("i", F.col("src").alias("p2"), F.col("level").alias("l2"))
    pairs = one.join(two, "i").where("p1 < p2 and l1 - l2 between 0 and 1").select("p1", "p2").distinct()
    return workloads.topk(workloads.common_interests(world, materialize(pairs, "met")), [F.desc("common"), F.asc("p1"), F.asc("p2")], k)


def closeness_kernel(edges: DataFrame, vertices: DataFrame, block: int = 512) -> DataFrame:
    """``(i, reach, dist_sum)``: vertices that each of ``vertices`` reaches, by the in-memory bit kernel alone, ``block`` ends of paths at once.

    The kernel runs on the turned edges, so what reaches a vertex there is what the
    vertex reaches.  Components that no task can hold are searched by Boolean rounds.
    """
    turned = materialize(edges.select(F.col("j").alias("i"), F.col("i").alias("j")), "turned")
    every = vertices.select("i").unionByName(turned.select("i")).unionByName(turned.select(F.col("j").alias("i"))).distinct()
    tasks, alone, rest = blocks.split(turned, every, 64)
    found = blocks.sums(tasks, True, max(1, block // 64)).select("i", "reach", "dist_sum")
    found = found.unionByName(alone.select("i", F.lit(1).cast("long").alias("reach"), F.lit(0).cast("long").alias("dist_sum")))
    if rest is not None:
        found = found.unionByName(traverse.msbfs(*rest, sr=lor_land).groupBy("i").agg(F.count("*").alias("reach"), F.sum("level").cast("long").alias("dist_sum")))
    summed = found.groupBy("i").agg(F.sum("reach").alias("reach"), F.sum("dist_sum").alias("dist_sum"))
    return summed.join(vertices.select("i").distinct(), "i", "left_semi")


def recursive_levels(spark: SparkSession, edges: DataFrame, source: int, max_level: int) -> DataFrame:
    """``(i, level)`` by recursive SQL: it enumerates walks, so it suits trees and short bounds only."""
    edges.createOrReplaceTempView("recursive_edges")
    walks = spark.sql(
        "WITH RECURSIVE walk(i, level) AS (SELECT CAST(:source AS BIGINT), 0 UNION ALL SELECT e.j, w.level + 1 FROM walk w JOIN recursive_edges e ON e.i = w.i WHERE w.level < :depth) SELECT i, min(level) AS level FROM walk GROUP BY i",
        args={"source": source, "depth": max_level},
    )
    return walks
