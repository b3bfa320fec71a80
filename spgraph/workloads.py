"""The four graph queries and the navigation examples, each with its strategies."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spgraph import components
from spgraph.functions.semiring import any_pair, plus_times
from spgraph.operators import algebra as al
from spgraph.operators import centrality, traverse
from spgraph.plans import ir
from spgraph.sources.worlds import Messages, Purchases, World
from spgraph.storage import materialize


def topk(df: DataFrame, order: list[Column], k: int | None) -> DataFrame:
    """The first ``k`` rows in a total order; all of them for None."""
    ordered = df.orderBy(*order)
    return ordered if k is None else ordered.limit(k)


# Fewest hops over frequent contact -----------------------------------------------------------------


def reply_counts(world: Messages, masked: bool = True) -> DataFrame:
    """``(i, j, x)``: replies that i wrote to comments of j, of acquaintances only when ``masked``.

    Replies are counted by author and parent before the parent's author is joined.
    """
    creator = world.creator
    written = world.reply_of.join(creator.select("i", F.col("j").alias("author")), "i").groupBy("author", "j").agg(F.count("*").alias("n"))
    to = written.join(creator.select(F.col("i").alias("j"), F.col("j").alias("other")), "j").where("author <> other")
    if masked:
        to = to.join(world.knows.select(F.col("i").alias("author"), F.col("j").alias("other")), ["author", "other"], "left_semi")
    return to.groupBy(F.col("author").alias("i"), F.col("other").alias("j")).agg(F.sum("n").alias("x"))


def mutual_edges(world: Messages, x: int, counts: DataFrame | None = None) -> DataFrame:
    """``(i, j)`` of acquaintances who both replied more than ``x`` times to the other; for -1 all acquaintances."""
    if x < 0:
        return world.knows
    over = al.select(al.matrix(reply_counts(world) if counts is None else counts), "gt", x).to_pattern()
    return over.df.intersect(al.transpose(over).df.select("i", "j"))


def contact_distances(world: Messages, pairs: DataFrame, x: int, strategy: str = "materialize", trace: list | None = None) -> DataFrame:
    """``(pair, v1, v2, hops)``: fewest hops between people over edges of :func:`mutual_edges`.

    ``materialize`` makes the induced graph first; ``lazy`` tests only the edges
    that the search touches, which reads less where it ends early.
    """
    if strategy == "materialize" or x < 0:
        return traverse.bidirectional_pairs(materialize(mutual_edges(world, x), "induced"), pairs, trace=trace)
    if strategy != "lazy":
        raise ValueError("strategy must be materialize or lazy")
    return _lazy_distances(world, pairs, x, trace)


def _lazy_distances(world: Messages, pairs: DataFrame, x: int, trace: list | None) -> DataFrame:
    """Each step counts replies only between the people on a shell and their acquaintances."""
    knows = world.knows
    author = world.creator.select("i", F.col("j").alias("author"))
    parent = world.creator.select(F.col("i").alias("j"), F.col("j").alias("other"))

    def over(near: DataFrame, i: str, j: str) -> DataFrame:
        """Of ``near`` (i, j) those with more than x replies from one to the other."""
        asked = near.select(F.col(i).alias("author"), F.col(j).alias("other"))
        mine = world.reply_of.join(author, "i").join(asked.select("author").distinct(), "author", "left_semi")
        counted = mine.join(parent, "j").join(asked, ["author", "other"], "left_semi").groupBy("author", "other").count()
        return counted.where(F.col("count") > x).select(F.col("author").alias(i), F.col("other").alias(j))

    def expand(shell: DataFrame) -> DataFrame:
        near = knows.join(shell.select("i").distinct(), "i", "left_semi")
        edges = over(near, "i", "j").join(over(near, "j", "i"), ["i", "j"], "left_semi")
        return shell.join(edges, "i").select("pair", F.col("j").alias("i")).distinct()

    return traverse.bidirectional_pairs(None, pairs, expand=expand, trace=trace)


def frequent_contact_distance(world: Messages, p1: int, p2: int, x: int, strategy: str = "materialize") -> DataFrame:
    """One row ``(p1, p2, x, hops)``; -1 without a route or for unknown people, 0 from a person to themselves."""
    pairs = world.spark.createDataFrame([(0, p1, p2)], "pair int, v1 long, v2 long")
    hops = contact_distances(world, pairs, x, strategy)
    return hops.select(F.col("v1").alias("p1"), F.col("v2").alias("p2"), F.lit(x).alias("x"), "hops")


# Largest community of an interest ----------------------------------------------------------------


def masked_interest(world: Purchases, born, least: int = 1) -> DataFrame:
    """``(tag, v)`` of people interested in a tag and born on or after a date."""
    mask = world.person.where(F.col("birthday") >= F.lit(born).cast("date")).select(F.col("id").alias("i"))
    return world.interest(least).join(mask, "i", "left_semi").select("tag", F.col("i").alias("v"))


def tag_ranges(world: Purchases, born, least: int = 1, strategy: str = "grouped", trace: list | None = None) -> DataFrame:
    """``(tag_name, range)``: people in the largest component of each tag's induced graph; 0 where no one qualifies.

    ``grouped`` solves tags in tasks, and those too large for one, or all with a ``trace``, in the same rounds; ``loop`` solves
    one tag after the other and suits a few small tags only.
    """
    people = materialize(masked_interest(world, born, least), "interested")
    if strategy == "grouped":
        ends = people.select("tag", F.col("v").alias("i"))
        edges = world.knows.where("i < j").join(ends, "i").join(people.select("tag", F.col("v").alias("j")), ["tag", "j"], "left_semi").select("tag", "i", "j")
        comps = components.by_group(edges, people, "tag") if trace is None else components.hook_shortcut(edges, people, ["tag"], trace)
    elif strategy == "loop":
        comps = None
        for row in people.select("tag").distinct().orderBy("tag").collect():  # one row a tag: a strategy for few tags
            own = people.where(F.col("tag") == row.tag).select("v")
            edges = world.knows.join(own.select(F.col("v").alias("i")), "i", "left_semi").join(own.select(F.col("v").alias("j")), "j", "left_semi").select("i", "j")
            part = components.hook_shortcut(edges, own, trace=trace).select(F.lit(row.tag).alias("tag"), "v", "comp")
            comps = part if comps is None else comps.unionByName(part)
        if comps is None:
            comps = people.select("tag", "v", F.col("v").alias("comp"))
    else:
        raise ValueError("strategy must be grouped or loop")
    largest = comps.groupBy("tag", "comp").count().groupBy(F.col("tag").alias("name")).agg(F.max("count").alias("range"))
    return world.tag.join(largest, "name", "left").select(F.col("name").alias("tag_name"), F.coalesce("range", F.lit(0)).cast("long").alias("range"))


def largest_interest_communities(world: Purchases, k: int | None, born, least: int = 1, strategy: str = "grouped") -> DataFrame:
    return topk(tag_ranges(world, born, least, strategy), [F.desc("range"), F.asc("tag_name")], k)


# Nearby similar pairs -----------------------------------------------------------------------------


def descendants(world: Purchases, place: int) -> DataFrame:
    """``(place)``: the place and all below it."""
    tree = world.place.where("parent is not null").select(F.col("parent").alias("i"), F.col("id").alias("j"))
    root = world.spark.createDataFrame([(place,)], "i long")
    return traverse.bfs(tree, root).select(F.col("i").alias("place"))


def people_of_place(world: Purchases, place: int, include_descendants: bool = False, residence_only: bool = False) -> DataFrame:
    """``(i)``: people who live in a place, or study or work at an organisation there."""
    where = descendants(world, place) if include_descendants else world.spark.createDataFrame([(place,)], "place long")
    homes = world.person.join(F.broadcast(where), "place", "left_semi").select(F.col("id").alias("i"))
    if residence_only:
        return homes
    local = world.organisation.join(F.broadcast(where), "place", "left_semi").select(F.col("id").alias("j"))
    jobs = world.works_at.unionByName(world.studies_at).join(local, "j", "left_semi").select("i")
    return homes.unionByName(jobs).distinct()


def meetings(world: Purchases, locals_: DataFrame, h: int, prune: bool = True, trace: list | None = None) -> DataFrame:
    """``(src, i, weight)``: where searches of half the hops from all local people have been.

    Weight 2 within floor(h/2) hops, 1 on the ring after that for odd h.  Two
    people are within h hops exactly if some vertex has weights of them that sum to
    more than 2.  Pruned, vertices whose whole weight is no more than 2 are left out.
    """
    half = h // 2
    seen = traverse.msbfs(world.knows, locals_, max_level=half + h % 2, trace=trace)
    weighed = seen.select("src", "i", F.when(F.col("level") <= half, 2).otherwise(1).alias("weight"))
    if prune:
        busy = weighed.groupBy("i").agg(F.sum("weight").alias("w")).where("w > 2").select("i")
        weighed = weighed.join(busy, "i", "left_semi")
    return materialize(weighed, "meetings")


def meet_pairs(weighed: DataFrame) -> DataFrame:
    """``(p1, p2)`` with p1 < p2 of people who meet."""
    a = weighed.select("i", F.col("src").alias("p1"), F.col("weight").alias("w1"))
    b = weighed.select("i", F.col("src").alias("p2"), F.col("weight").alias("w2"))
    return a.join(b, "i").where("p1 < p2 and w1 + w2 > 2").select("p1", "p2").distinct()


def common_interests(world: Purchases, pairs: DataFrame, least: int = 1) -> DataFrame:
    """``(p1, p2, common)``: tags that both of a pair have; pairs without one keep 0.

    The product of interests with their transpose, under the mask of the pairs: it
    starts from the pairs, so that only asked-for cells are made.
    """
    interest = world.interest(least)
    one = pairs.join(interest.select(F.col("i").alias("p1"), "tag"), "p1")
    both = one.join(interest.select(F.col("i").alias("p2"), "tag"), ["p2", "tag"], "left_semi")
    counted = both.groupBy("p1", "p2").agg(F.count("*").alias("common"))
    return pairs.join(counted, ["p1", "p2"], "left").select("p1", "p2", F.coalesce("common", F.lit(0)).cast("long").alias("common"))


def nearby_similar_pairs(world: Purchases, k: int | None, h: int, place: int, include_descendants: bool = False, residence_only: bool = False, least: int = 1, prune: bool = True, min_common: int = 0, trace: list | None = None) -> DataFrame:
    """``(p1, p2, common)``: pairs of local people within h hops of the whole graph, by common tags."""
    locals_ = materialize(people_of_place(world, place, include_descendants, residence_only), "locals")
    pairs = materialize(meet_pairs(meetings(world, locals_, h, prune, trace)), "met")
    scored = common_interests(world, pairs, least).where(F.col("common") >= min_common)
    return topk(scored, [F.desc("common"), F.asc("p1"), F.asc("p2")], k)


# Central people of a topic ------------------------------------------------------------------------


def topic_members(world: Purchases, tag: str) -> DataFrame:
    """``(i)``: members of any forum with the tag: a column of one matrix, pushed along another."""
    forums = al.vector(world.part_tag.where(F.col("tag") == tag).select("i"))
    return al.vecmat(forums, al.matrix(world.members_in(forums.df)), any_pair).df


def induced(edges: DataFrame, members: DataFrame) -> DataFrame:
    """Edges among members: diag * A * diag, which the rewrites make two semi-joins."""
    d = ir.diag(al.vector(members))
    product = ir.matmul(ir.matmul(d, ir.leaf(al.matrix(edges)), any_pair), d, any_pair)
    return ir.lower(ir.rewrite(product)).df.select("i", "j")


def topic_centrality(world: Purchases, tag: str, method: str = "bitwise", trace: list | None = None) -> DataFrame:
    """``(i, reach, dist_sum, ccv)`` of the members of a topic in their induced graph."""
    members = materialize(topic_members(world, tag), "members")
    edges = materialize(induced(world.knows, members), "induced")
    return centrality.closeness(edges, members, method, trace=trace)


def topic_central_people(world: Purchases, k: int | None, tag: str, method: str = "bitwise") -> DataFrame:
    """``(person_id, reach, dist_sum, ccv)``, the most central first; ties by id."""
    scored = topic_centrality(world, tag, method).select(F.col("i").alias("person_id"), "reach", "dist_sum", F.round("ccv", 9).alias("ccv"))
    return topk(scored, [F.desc("ccv"), F.asc("person_id")], k)


# Navigation ---------------------------------------------------------------------------------------


def forum_member_places(world: Purchases, count: bool = False) -> DataFrame:
    """``(forum, place[, n])``: places where a forum's members live, over any.pair or, counting, plus.times."""
    home = world.person.select(F.col("id").alias("i"), F.col("place").alias("j"))
    made = ir.lower(ir.matmul(ir.leaf(al.matrix(world.member)), ir.leaf(al.matrix(home)), plus_times if count else any_pair)).df
    out = made.withColumnRenamed("i", "forum").withColumnRenamed("j", "place")
    return out.withColumnRenamed("x", "n") if count else out


def members_of(world: Purchases, forums: list[int]) -> DataFrame:
    """``(person)`` in any of the forums: a frontier pushed one step."""
    frontier = al.vector(world.spark.createDataFrame([(f,) for f in forums], "i long"))
    return al.vecmat(frontier, al.matrix(world.member), any_pair).df.withColumnRenamed("i", "person")


def graph_stats(world: World, vertices: dict[str, DataFrame], edges: dict[str, DataFrame]) -> DataFrame:
    """``(kind, element, n)`` for each vertex and edge type, and totals."""
    parts = [df.agg(F.count("*").alias("n")).select(F.lit(kind).alias("kind"), F.lit(name).alias("element"), "n") for kind, own in (("vertex", vertices), ("edge", edges)) for name, df in own.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.rollup("kind", "element").agg(F.sum("n").alias("n")).where("kind is not null").select("kind", F.coalesce("element", F.lit("total")).alias("element"), "n")
