"""The given tables as property graphs, each edge type by a fixed rule.

A world is lazy: an element is planned when first asked for and reads only the
columns of its rule.  :meth:`World.load` writes the elements a caller names once,
clustered for traversal, and is what load time measures.
"""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spgraph.operators.relational import previous
from spgraph.sources.tables import read
from spgraph.storage import materialize

MEMBER_QUANTITY = 25
REGION_BASE = 1000


class World:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def table(self, name: str) -> DataFrame:
        return read(self.spark, self.sf_dir, name)

    def load(self, *names: str) -> World:
        """Write the named elements to the shared folder and use what was written from then on."""
        for name in names:
            self.__dict__[name] = materialize(getattr(self, name), name)
        return self


class Purchases(World):
    """World P: people are customers, tags are brand and type of parts, forums are parts, organisations are suppliers."""

    def ordered(self, *columns: str | Column) -> DataFrame:
        """These columns of order lines with their customer; the orders of a partition are held, whose key is theirs alone, so that no side is sorted."""
        orders = self.table("orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("person"))
        return self.table("lineitem").select("l_orderkey", *columns).join(orders.hint("shuffle_hash"), "l_orderkey")

    @cached_property
    def lines(self) -> DataFrame:
        """Order lines with their customer."""
        return self.ordered("l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_shipdate")

    @cached_property
    def person(self) -> DataFrame:
        """``(id, birthday, place)``; the birthday is the first order's date."""
        born = self.table("orders").groupBy(F.col("o_custkey").alias("id")).agg(F.min(F.to_date("o_orderdate")).alias("birthday"))
        return self.table("customer").select(F.col("c_custkey").alias("id"), F.col("c_nationkey").cast("long").alias("place")).join(born, "id", "left").select("id", "birthday", "place")

    @cached_property
    def part_tag(self) -> DataFrame:
        """``(i, tag)``: a part's tags: brand, type, and both joined."""
        p = self.table("part")
        return p.select(F.col("p_partkey").alias("i"), F.explode(F.array("p_brand", "p_type", F.concat_ws("/", "p_brand", "p_type"))).alias("tag")).distinct()

    @cached_property
    def tag(self) -> DataFrame:
        """``(name)`` of the fine tags."""
        return self.table("part").select(F.concat_ws("/", "p_brand", "p_type").alias("name")).distinct()

    @cached_property
    def interest_lines(self) -> DataFrame:
        """``(i, tag, n)``: lines of a fine tag that a person bought."""
        tags = self.table("part").select(F.col("p_partkey").alias("l_partkey"), F.concat_ws("/", "p_brand", "p_type").alias("tag"))
        return self.lines.join(tags, "l_partkey").groupBy(F.col("person").alias("i"), "tag").agg(F.count("*").alias("n"))

    def interest(self, least: int = 1) -> DataFrame:
        """``(i, tag)`` of people who bought at least ``least`` lines of the tag."""
        return self.interest_lines.where(F.col("n") >= least).select("i", "tag")

    @cached_property
    def member(self) -> DataFrame:
        """``(i, j)``: forum (part) to member (person with a line of at least 25 pieces)."""
        return self.lines.where(F.col("l_quantity") >= MEMBER_QUANTITY).select(F.col("l_partkey").alias("i"), F.col("person").alias("j")).distinct()

    def members_in(self, forums: DataFrame) -> DataFrame:
        """``(i, j)`` of :attr:`member` in some forums ``(i)``, perhaps repeated; unless they are written, lines of other forums are left out before their customer is looked up."""
        member = self.__dict__.get("member")
        if not hasattr(member, "_spgraph_path"):
            member = self.lines.where(F.col("l_quantity") >= MEMBER_QUANTITY).select(F.col("l_partkey").alias("i"), F.col("person").alias("j"))
        return member.join(forums.select("i"), "i", "left_semi")

    @cached_property
    def knows(self) -> DataFrame:
        """``(i, j)`` both ways: two people with the same part shipped in the same week of seven days from 1995-01-01.

        Lines are dealt out once, by part and week; only those cells in which two people
        meet, which the smallest and the largest person of a cell tell, are gathered.
        """
        week = F.floor(F.datediff(F.to_date("l_shipdate"), F.lit("1995-01-01").cast("date")) / 7)
        cell = ["l_partkey", "week"]
        whole = " and ".join(f"{c} is not null" for c in ("person", *cell))
        seen = self.ordered("l_partkey", week.alias("week")).where(whole).select("person", *cell).repartition(*cell)
        own = Window.partitionBy(*cell)
        shared = seen.select("*", F.min("person").over(own).alias("low"), F.max("person").over(own).alias("high")).where("low < high")
        met = shared.groupBy(*cell).agg(F.collect_set("person").alias("people"))
        return met.select(F.explode("people").alias("i"), "people").select("i", F.explode("people").alias("j")).where("i <> j").distinct()

    @cached_property
    def place(self) -> DataFrame:
        """``(id, name, parent)``: nations in regions; regions have ids from 1000."""
        nation = self.table("nation").select(F.col("n_nationkey").cast("long").alias("id"), F.col("n_name").alias("name"), (F.col("n_regionkey") + REGION_BASE).cast("long").alias("parent"))
        region = self.table("region").select((F.col("r_regionkey") + REGION_BASE).cast("long").alias("id"), F.col("r_name").alias("name"), F.lit(None).cast("long").alias("parent"))
        return nation.unionByName(region)

    @cached_property
    def organisation(self) -> DataFrame:
        """``(id, place)``."""
        return self.table("supplier").select(F.col("s_suppkey").alias("id"), F.col("s_nationkey").cast("long").alias("place"))

    def _supplier_by(self, best) -> DataFrame:
        return self.lines.groupBy(F.col("person").alias("i")).agg(best("l_suppkey").alias("j"))

    @cached_property
    def works_at(self) -> DataFrame:
        """``(i, j)``: the supplier of a person's dearest line; ties by order, line, supplier, part, the smallest first."""
        key = F.struct(F.col("l_extendedprice"), *[-F.col(c) for c in ("l_orderkey", "l_linenumber", "l_suppkey", "l_partkey")])
        return self._supplier_by(lambda c: F.max_by(c, key))

    @cached_property
    def studies_at(self) -> DataFrame:
        """``(i, j)``: the supplier of a person's first shipped line; the same ties."""
        key = F.struct("l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", "l_partkey")
        return self._supplier_by(lambda c: F.min_by(c, key))


class Messages(World):
    """World M: people are users, comments are events, threads are the number ``k`` in an event's properties."""

    @cached_property
    def comment(self) -> DataFrame:
        """``(id, ts, person, thread)``."""
        thread = F.get_json_object("props", "$.k").cast("int")
        return self.table("events").select(F.col("event_id").alias("id"), "ts", F.col("user_id").alias("person"), thread.alias("thread"))

    @cached_property
    def person(self) -> DataFrame:
        return self.comment.select(F.col("person").alias("id")).distinct()

    @cached_property
    def creator(self) -> DataFrame:
        """``(i, j)``: comment to person."""
        return self.comment.select(F.col("id").alias("i"), F.col("person").alias("j"))

    @cached_property
    def reply_of(self) -> DataFrame:
        """``(i, j)``: comment to the comment before it in its thread, by time and id."""
        ordered = previous(self.comment.where("thread is not null").select("id", "ts", "thread"), ["thread"], "ts", "id", "before")
        return ordered.select(F.col("id").alias("i"), F.col("before").alias("j")).where("j is not null")

    @cached_property
    def knows(self) -> DataFrame:
        """``(i, j)`` both ways: two people with a comment in the same thread and clock hour."""
        seen = self.comment.select("person", "thread", F.date_trunc("hour", F.col("ts")).alias("hour")).distinct()
        other = seen.select(F.col("person").alias("j"), "thread", "hour")
        return seen.withColumnRenamed("person", "i").join(other, ["thread", "hour"]).where("i <> j").select("i", "j").distinct()


class Chains(World):
    """World C: turns of conversations; a vertex's number is ``conv_id * 1000 + turn``."""

    WIDTH = 1000

    @cached_property
    def vertex(self) -> DataFrame:
        return self.table("conversations").select("conv_id", "turn", (F.col("conv_id") * self.WIDTH + F.col("turn")).alias("v")).distinct()

    @cached_property
    def reply_of(self) -> DataFrame:
        """``(i, j)``: turn to the turn before it."""
        return self.vertex.where("turn > 0").select(F.col("v").alias("i"), (F.col("v") - 1).alias("j"))


class Vectors(World):
    """World V: vectors of one label whose cosine reaches a threshold."""

    def near(self, least: float = 0.3) -> DataFrame:
        """``(i, j, cos)`` with i < j of vectors of the same label, rounded to 9 digits."""
        v = self.table("embeddings").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
        norm = F.sqrt(F.aggregate("e", F.lit(0.0), lambda s, x: s + x * x))
        v = v.withColumn("norm", norm)
        a, b = (v.select(F.col("vec_id").alias(i), "label", F.col("e").alias(f"e{i}"), F.col("norm").alias(f"n{i}")) for i in "ij")
        dot = F.aggregate(F.zip_with("ei", "ej", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
        return a.join(b, "label").where("i < j").select("i", "j", F.round(dot / (F.col("ni") * F.col("nj")), 9).alias("cos")).where(F.col("cos") >= least)


class Texts(World):
    """World D: documents with equal normalised text, links of pages."""

    @cached_property
    def same_text(self) -> DataFrame:
        """``(i, j)``: a document to the first document of the same normalised text (a star a class, not all pairs)."""
        digest = F.md5(F.trim(F.lower(F.regexp_replace("text", r"\s+", " "))))
        docs = self.table("documents").select("doc_id", digest.alias("d"))
        first = docs.groupBy("d").agg(F.min("doc_id").alias("j"))
        return docs.join(first, "d").where("doc_id <> j").select(F.col("doc_id").alias("i"), "j")

    @cached_property
    def links(self) -> DataFrame:
        """``(page, target)``: values of href in a page, each once."""
        found = F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1)).alias("target")
        return self.table("pages").select(F.col("page_id").alias("page"), found).distinct()
