"""Mixing sources to target weights by capped water-filling; DataFrame operations only.

Sources, ordered by code point with the missing source last, weigh 5, 2, 1 and so
on in turn and share all words.  A source stops at ``max_epochs`` times its size;
what it cannot take is shared among the others by weight until none is above.
Each round is one aggregate over the table of sources, and a round caps at least
one more source or is the last.

A source's documents are then taken whole as often as its target allows, and a
seeded share of them once more.  That share is a prefix of the source's documents
in the order of a hash of their ids and texts, so it ends within one document of
the target.  The prefix is found by descending a 256-way histogram of the hash,
whose rows are aggregated before any shuffle; only the documents of one last
bucket are sorted, equal ones as one row with their number.  Each document then
compares itself with its source's cut, so texts are not shuffled.  Where the cut
falls among equal rows, which nothing tells apart, these alone are written,
numbered by partition, and the first so many of them are taken.

Nulls and empty texts have size zero and are never taken; repeated rows count
each, however many there are; rows without an id are told apart by their texts; an
empty table gives an empty result; other columns are kept by :func:`mix` and
ignored by :func:`plan_mix`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spgraph.llm.common import WORD
from spgraph.relabel import ROW_BITS, dense_ids
from spgraph.storage import materialize

#: Bits of the hash that order a source's documents, and bits of one histogram level.
HASH_BITS, LEVEL_BITS = 60, 8


def _keys(seed: int, id_col: str, text_col: str, source_col: str) -> tuple:
    key = F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.lit(":"), F.coalesce(F.col(text_col), F.lit("")))
    words = F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long")
    return F.col(id_col), F.col(source_col), words, F.conv(F.substring(F.md5(key), 1, HASH_BITS // 4), 16, 10).cast("long")


def sizes(docs: DataFrame, seed: int, id_col: str, text_col: str, source_col: str) -> DataFrame:
    """``(doc_id, source, size, u)``: words of a document and its place in the seeded order."""
    return docs.select(*[c.alias(n) for n, c in zip(("doc_id", "source", "size", "u"), _keys(seed, id_col, text_col, source_col), strict=True)])


def targets(sized: DataFrame, weights: tuple[int, ...], max_epochs: int) -> DataFrame:
    """``(source, source_size, target, whole, need)`` for each source.

    ``whole`` repetitions of everything and ``need`` more words make the target.
    """
    by_source = materialize(sized.groupBy("source").agg(F.sum("size").alias("source_size")), "sources")
    ranks = dense_ids(by_source, "source", nulls=True)
    weight = F.element_at(F.array(*[F.lit(w) for w in weights]), (F.col("dense_id") % len(weights) + 1).cast("int"))
    weighed = by_source.join(ranks, by_source.source.eqNullSafe(ranks.sparse_id)).select("source", "source_size", weight.alias("weight"))
    weighed = materialize(weighed.withColumn("cap", F.col("source_size") * max_epochs), "weighed")
    exact = lambda c: F.col(c).cast("decimal(19,0)")
    all_ = weighed.agg(F.sum("source_size").alias("words"), F.sum("weight").alias("weights")).head()
    words, total = int(all_.words or 0), int(all_.weights or 0)
    rest, share, capped = words, total, F.lit(False)
    while total:
        # Above its cap at the present level; numbers stay whole, so ties are exact.
        capped = exact("weight") * F.lit(rest).cast("decimal(19,0)") > exact("cap") * F.lit(share).cast("decimal(19,0)")
        held = weighed.where(capped).agg(F.sum("cap").alias("cap"), F.sum("weight").alias("weight")).head()
        after = words - int(held.cap or 0), total - int(held.weight or 0)
        if after == (rest, share) or after[1] == 0:
            break
        rest, share = after
    level = F.when(capped, F.col("cap").cast("double")).otherwise((exact("weight") * F.lit(rest).cast("decimal(19,0)")).cast("double") / F.lit(float(max(share, 1))))
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)
    out = weighed.select("source", "source_size", level.alias("target")).withColumn("whole", whole.cast("long"))
    return materialize(out.withColumn("need", F.col("target") - F.col("whole") * F.col("source_size")), "targets")


def _same(left: DataFrame, right: DataFrame):
    return left["source"].eqNullSafe(right["source"])


def cuts(sized: DataFrame, goals: DataFrame, levels: int) -> DataFrame:
    """``goals`` with the end of each source's prefix: ``prefix``, a bucket of the hash, and ``last``, the last document taken in it."""
    # What is still open of each source: the documents whose hash starts with `prefix`.
    open_ = goals.where("need > 0").select("source", F.lit(0).cast("long").alias("prefix"), F.col("need").alias("left"))
    for level in range(levels):
        shift = HASH_BITS - LEVEL_BITS * (level + 1)
        inside = sized.join(open_, _same(sized, open_) & (F.shiftright(sized["u"], shift + LEVEL_BITS) == open_["prefix"]))
        bars = inside.groupBy(sized["source"].alias("source"), F.shiftright("u", shift).alias("bar"), "left").agg(F.sum("size").alias("words"))
        above = Window.partitionBy("source").orderBy("bar").rowsBetween(Window.unboundedPreceding, -1)
        summed = bars.withColumn("before", F.coalesce(F.sum("words").over(above), F.lit(0)))
        # The bucket in which the need ends: the first to pass it.
        ends = summed.where("before + words > left").groupBy("source").agg(F.min_by(F.struct("bar", "before", "left"), "bar").alias("e"))
        open_ = materialize(ends.select("source", F.col("e.bar").alias("prefix"), (F.col("e.left") - F.col("e.before")).alias("left")), "open")
    inside = sized.join(open_, _same(sized, open_) & (F.shiftright(sized["u"], HASH_BITS - LEVEL_BITS * levels) == open_["prefix"]))
    peers = inside.where("size > 0").groupBy(sized["source"].alias("source"), "left", "u", "doc_id", "size").agg(F.count("*").alias("many"))
    order = Window.partitionBy("source").orderBy("u", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = peers.withColumn("before", F.coalesce(F.sum(F.col("size") * F.col("many")).over(order), F.lit(0)))
    # Of equal rows the k-th is taken if it starts at most half its size before the end of the need.
    fits = lambda k: F.col("before") + (k - 1) * F.col("size") + F.col("size") / 2 <= F.col("left")
    near = F.floor((F.col("left") - F.col("before")) / F.col("size") + 0.5)
    counted = placed.withColumn("near", near).withColumn("fit", F.col("near") - (~fits(F.col("near"))).cast("long") + fits(F.col("near") + 1).cast("long"))
    taken = counted.where("fit >= 1").withColumn("share", F.least("fit", "many"))
    last = taken.groupBy("source").agg(F.max(F.struct("u", "doc_id", "size")).alias("last"), F.max_by("share", F.struct("u", "doc_id", "size")).alias("share"), F.max_by("many", F.struct("u", "doc_id", "size")).alias("many"))
    ended = open_.join(last, _same(open_, last), "left").select(open_["source"].alias("_source"), "prefix", "last", "share", "many")
    return materialize(goals.join(ended, goals["source"].eqNullSafe(ended["_source"]), "left").drop("_source"), "cuts")


def repetitions(rows: DataFrame, cut: DataFrame, levels: int, max_epochs: int) -> DataFrame:
    """``rows`` (``doc_id``, ``source``, ``size``, ``u`` and others) with ``source_size``, ``target`` and ``times``.

    A row compares itself with its source's cut; only the table of sources is joined.
    """
    split = bool(cut.where("share < many").head(1))  # a cut among equal rows
    cut = cut.withColumnRenamed("source", "_source")
    joined = rows.join(cut, rows["source"].eqNullSafe(cut["_source"])).drop("_source")
    bucket = F.shiftright("u", HASH_BITS - LEVEL_BITS * levels)
    place = F.struct("u", "doc_id", "size")
    within = (bucket == F.col("prefix")) & F.coalesce(place <= F.col("last"), F.lit(False))
    # Without an end the whole source is within the need, or there is no need.
    extra = F.when(F.col("prefix").isNull(), F.col("need") > 0).otherwise((bucket < F.col("prefix")) | within).cast("int")

    def counted(df: DataFrame, more) -> DataFrame:
        times = F.when(F.col("size") > 0, F.least(F.col("whole") + more, F.lit(max_epochs))).otherwise(0)
        return df.withColumn("times", times.cast("int")).drop("whole", "need", "prefix", "last", "share", "many", "_more")

    if not split:
        return counted(joined, extra)
    edge = F.coalesce((F.col("share") < F.col("many")) & place.eqNullSafe(F.col("last")), F.lit(False))
    return counted(joined.where(~edge), extra).unionByName(counted(*_numbered(joined.where(edge))))


def _numbered(edge: DataFrame) -> tuple[DataFrame, Column]:
    """Equal rows at a cut, and whether each is among the first ``share`` of its source's; they are numbered by partition and prefix sums."""
    columns = edge.columns
    part = F.shiftright("_at", ROW_BITS)
    written = materialize(edge.withColumn("_at", F.monotonically_increasing_id()), "edge")
    counts = written.groupBy("source", part.alias("_part")).agg(F.count("*").alias("_n"))
    above = Window.partitionBy("source").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select(F.col("source").alias("_source"), "_part", F.coalesce(F.sum("_n").over(above), F.lit(0)).alias("_base"))
    within = Window.partitionBy("source", "_part").orderBy("_at")
    ranked = written.withColumn("_part", part).withColumn("_rank", F.row_number().over(within))
    found = ranked.join(bases, ranked["source"].eqNullSafe(bases["_source"]) & (ranked["_part"] == bases["_part"])).select(*[ranked[c] for c in columns], (F.col("_base") + F.col("_rank")).alias("_place"))
    return found.select(*columns, (F.col("_place") <= F.col("share")).cast("int").alias("_more")), F.col("_more")


def _decide(docs: DataFrame, weights, max_epochs, seed, levels, id_col, text_col, source_col) -> tuple[DataFrame, DataFrame]:
    sized = materialize(sizes(docs, seed, id_col, text_col, source_col), "sizes")
    return sized, cuts(sized, targets(sized, weights, max_epochs), levels)


def plan_mix(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), max_epochs: int = 3, seed: int = 42, levels: int = 2, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """``(doc_id, source, size, source_size, target, times)``: how often the mix takes each document."""
    sized, cut = _decide(docs, weights, max_epochs, seed, levels, id_col, text_col, source_col)
    return repetitions(sized, cut, levels, max_epochs).select("doc_id", "source", "size", "source_size", "target", "times")


def mix(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), max_epochs: int = 3, seed: int = 42, levels: int = 2, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mix itself: the rows of ``docs``, each as often as it is taken, with the columns of ``docs``.

    Texts are not moved, but for equal rows at the end of a source's share.
    """
    _, cut = _decide(docs, weights, max_epochs, seed, levels, id_col, text_col, source_col)
    marked = docs.select(F.struct(*docs.columns).alias("_row")).select("_row", *[c.alias(n) for n, c in zip(("doc_id", "source", "size", "u"), _keys(seed, f"_row.{id_col}", f"_row.{text_col}", f"_row.{source_col}"), strict=True)])
    taken = repetitions(marked, cut, levels, max_epochs).where("times > 0")
    return taken.select("_row", F.explode(F.sequence(F.lit(1), F.col("times")))).select("_row.*")
