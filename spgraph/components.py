"""Connected components by minimum-parent hooking with shortcutting, and the label-spreading baseline.

Labels live in a DataFrame ``(v, p)``: every vertex and its parent.  Each round
proposes grandparents across edges, keeps the minimum per slot and shortcuts;
a parent is always a vertex of the same component and never rises, so the loop
ends with the smallest vertex id of each component.  Hubs are met only by joins
that AQE may split and by aggregates that combine before the shuffle.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spgraph.storage import drop, materialize


def symmetric(edges: DataFrame, keys: list[str]) -> DataFrame:
    """Both directions of ``(keys..., i, j)``, without loops, nulls or repeats."""
    kept = edges.where("i is not null and j is not null and i <> j").select(*keys, "i", "j")
    ways = F.array(F.struct("i", "j"), F.struct(F.col("j").alias("i"), F.col("i").alias("j")))  # the input is planned once
    return kept.select(*keys, F.explode(ways).alias("e")).select(*keys, "e.i", "e.j").distinct()


def hook_shortcut(edges: DataFrame, vertices: DataFrame | None = None, keys: list[str] | None = None, trace: list | None = None) -> DataFrame:
    """``edges(keys..., i, j)`` and optional ``vertices(keys..., v)`` to ``(keys..., v, comp)``.

    With ``keys`` every group is solved in the same jobs, one round for all of
    them.  Vertices without edges are their own component; null ends are
    ignored; an empty input gives an empty result.  ``trace`` receives one dict
    per round.
    """
    keys = keys or []
    both = materialize(symmetric(edges, keys), "edges")
    # A first parent: the smallest of the vertex and its neighbours.
    start = both.groupBy(*keys, F.col("i").alias("v")).agg(F.min("j").alias("m"))
    labels = materialize(start.select(*keys, "v", F.least("v", "m").alias("p")), "labels")
    rounds = 0
    while True:
        rounds += 1
        parent = labels.select(*keys, F.col("v").alias("p"), F.col("p").alias("g"))
        # Grandparents; a root's rows can be many, the joined side has one row a vertex.
        grand = materialize(labels.join(parent, [*keys, "p"]).select(*keys, "v", "p", "g"), "grand")
        near = both.join(grand.select(*keys, F.col("v").alias("j"), F.col("g").alias("gj")), [*keys, "j"]).groupBy(*keys, F.col("i").alias("v")).agg(F.min("gj").alias("m"))
        mine = grand.join(near, [*keys, "v"]).select(*keys, "v", "p", "g", "m")
        hooked = mine.select(*keys, F.explode(F.array(F.struct(F.col("v").alias("s"), F.least("g", "m").alias("x")), F.struct(F.col("p").alias("s"), F.least("g", "m").alias("x")))).alias("o"))
        slots = hooked.groupBy(*keys, F.col("o.s").alias("v")).agg(F.min("o.x").alias("p"))
        after = materialize(slots.select(*keys, "v", "p"), "labels")
        before = labels.select(*keys, "v", F.col("p").alias("q"))
        changed = after.join(before, [*keys, "v"]).where("p <> q").count()
        if trace is not None:
            trace.append({"round": rounds, "changed": changed})
        drop(grand)
        drop(labels)
        labels = after
        if changed == 0:
            break
    drop(both)
    out = labels.select(*keys, "v", F.col("p").alias("comp"))
    if vertices is None:
        return out
    every = vertices.select(*keys, "v").where("v is not null").distinct()
    return every.join(out, [*keys, "v"], "left").select(*keys, "v", F.coalesce("comp", "v").alias("comp"))


def smallest(i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The vertices of some edges, and the smallest of each one's component."""
    ids, ends = np.unique(np.concatenate([i, j]), return_inverse=True)
    a, b = ends[: i.size], ends[i.size :]
    p = np.arange(ids.size)
    while True:
        g = p.copy()
        low = np.minimum(g[a], g[b])
        for slot in (a, b, g[a], g[b]):
            np.minimum.at(p, slot, low)
        p = p[p]
        if (p == g).all():
            return ids, ids[p]


def in_tasks(edges: DataFrame, key: str) -> DataFrame:
    """``edges(key, i, j)`` to ``(key, v, comp)``, as :func:`hook_shortcut`, each group of edges being solved in one task: for groups that fit one."""

    def run(batches):
        held = []

        def out():
            rows = pa.Table.from_batches(held)
            v, comp = smallest(*(rows[c].to_numpy() for c in ("i", "j")))
            return pa.RecordBatch.from_arrays([pa.repeat(rows[key][0], v.size), pa.array(v), pa.array(comp)], names=[key, "v", "comp"])

        for batch in batches:
            keys = batch.column(0)
            cuts = [0, *(np.flatnonzero(pa.compute.not_equal(keys.slice(1), keys.slice(0, len(keys) - 1)).to_numpy(zero_copy_only=False)) + 1).tolist(), len(keys)] if len(keys) else []
            for at, to in zip(cuts[:-1], cuts[1:], strict=True):
                if held and held[0].column(0)[0] != keys[at]:
                    yield out()
                    held.clear()
                held.append(batch.slice(at, to - at))
        if held:
            yield out()

    rows = edges.where("i is not null and j is not null and i <> j").select(key, F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"))
    partitions = int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(partitions, key).sortWithinPartitions(key).mapInArrow(run, f"{key} {rows.schema[key].dataType.simpleString()}, v long, comp long")


def by_group(edges: DataFrame, vertices: DataFrame, key: str, most: int = 4_000_000) -> DataFrame:
    """``(key, v, comp)`` as :func:`hook_shortcut` has it: groups of at most ``most`` edges in tasks, larger ones in rounds."""
    edges = materialize(edges.where(F.col(key).isNotNull()).select(key, "i", "j"), "edges")
    large = materialize(edges.groupBy(key).count().where(F.col("count") > most).select(key), "large")  # few: each has over ``most`` edges
    out = in_tasks(edges.join(large, key, "left_anti"), key)
    if large.head(1):
        out = out.unionByName(hook_shortcut(edges.join(large, key, "left_semi"), keys=[key]))
    every = vertices.select(key, "v").where("v is not null").distinct()
    return every.join(out, [key, "v"], "left").select(key, "v", F.coalesce("comp", "v").alias("comp"))


def label_spread(edges: DataFrame, vertices: DataFrame | None = None, trace: list | None = None) -> DataFrame:
    """Baseline: every vertex takes the smallest label around it, one hop a round.

    Same contract as :func:`hook_shortcut` without keys; the number of rounds is
    the longest distance to a component's smallest vertex.
    """
    both = materialize(symmetric(edges, []), "edges")
    labels = materialize(both.select(F.col("i").alias("v")).distinct().select("v", F.col("v").alias("p")), "labels")
    rounds = 0
    while True:
        rounds += 1
        offered = both.join(labels.select(F.col("v").alias("i"), "p"), "i").select(F.col("j").alias("v"), "p")
        after = materialize(labels.unionByName(offered).groupBy("v").agg(F.min("p").alias("p")), "labels")
        changed = after.join(labels.select("v", F.col("p").alias("q")), "v").where("p <> q").count()
        if trace is not None:
            trace.append({"round": rounds, "changed": changed})
        drop(labels)
        labels = after
        if changed == 0:
            break
    drop(both)
    out = labels.select("v", F.col("p").alias("comp"))
    if vertices is None:
        return out
    every = vertices.select("v").where("v is not null").distinct()
    return every.join(out, "v", "left").select("v", F.coalesce("comp", "v").alias("comp"))


def contract(edges: DataFrame, trace: list | None = None) -> DataFrame:
    """``edges(i, j)`` to ``(v, comp)`` of all vertices but each component's smallest, by contraction.

    Every vertex hooks to its smallest smaller neighbour, the trees are shortcut to
    their roots, and edges are replaced by the distinct edges between roots, until
    none is left.  Edges are read once or twice in all, as only those between
    different trees remain; use it where edges are many and components small or
    dense, :func:`hook_shortcut` where they are few.
    """
    order = (F.least("i", "j").alias("i"), F.greatest("i", "j").alias("j"))
    left = materialize(edges.where("i is not null and j is not null and i <> j").select(*order).distinct(), "edges")
    rounds = []
    while left.head(1):
        parents = materialize(left.groupBy(F.col("j").alias("v")).agg(F.min("i").alias("p")), "parents")
        jumps = 0
        while True:
            jumps += 1
            above = parents.select(F.col("v").alias("p"), F.col("p").alias("g"))
            higher = materialize(parents.join(above, "p", "left").select("v", F.coalesce("g", "p").alias("p"), F.col("g").isNotNull().alias("moved")), "parents")
            moved = higher.where("moved").head(1)
            drop(parents)
            parents = higher
            if not moved:
                break
        rounds.append(parents)
        ends = [parents.select(F.col("v").alias(c), F.col("p").alias(f"p{c}")) for c in "ij"]
        between = left.join(ends[1], "j").join(ends[0], "i", "left").select(F.coalesce("pi", "i").alias("i"), F.col("pj").alias("j")).where("i <> j")
        after = materialize(between.select(*order).distinct(), "edges")
        drop(left)
        left = after
        if trace is not None:
            trace.append({"round": len(rounds), "jumps": jumps, "edges": left.count()})
    if not rounds:
        return left.select(F.col("j").alias("v"), F.col("i").alias("comp"))
    # From the last round back: where a root went later is where its tree goes.
    out = rounds[-1].select("v", F.col("p").alias("comp"))
    for parents in reversed(rounds[:-1]):
        later = out.select(F.col("v").alias("p"), "comp")
        out = materialize(parents.join(later, "p", "left").select("v", F.coalesce("comp", "p").alias("comp")).unionByName(out), "components")
    return out
