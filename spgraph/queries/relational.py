"""Operators, sources and functions around the graph methods, on tables of the worlds."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spgraph import baselines
from spgraph.operators import bitset
from spgraph.operators import relational as rel
from spgraph.queries.registry import query, sql
from spgraph.sources import tables
from spgraph.sources.worlds import Chains, Messages, Purchases
from spgraph.storage import new_path

COUNTS = " UNION ALL ".join(f"SELECT '{t}' AS table_name, count(*) AS n_rows FROM {t}" for t in sorted(tables.TABLES))


def T(spark, d, name) -> DataFrame:
    return tables.read(spark, d, name)


# Sources and sinks --------------------------------------------------------------------------------


@query(COUNTS)
def src_parquet_counts(spark, d):
    return tables.counts(spark, d)


@query(sql("SELECT i, j FROM member", "member"))
def src_csv_roundtrip(spark, d):
    path = new_path(spark, "csv")
    Purchases(spark, d).member.write.option("sep", "|").option("header", True).csv(path)
    return tables.read_delimited(spark, path, "i long, j long")


@query(sql("SELECT i, tag, n FROM interest_lines", "interest_lines"))
def src_json_roundtrip(spark, d):
    path = new_path(spark, "json")
    Purchases(spark, d).interest_lines.write.json(path)
    return tables.read_json(spark, path, "i long, tag string, n long")


@query(sql("SELECT j AS i, count(*) AS n FROM member GROUP BY j", "member"))
def sink_bucketed_edges(spark, d):
    """Edges bucketed by person, then joined and counted by it without an exchange of the edges."""
    turned = Purchases(spark, d).member.select(F.col("j").alias("i"), F.col("i").alias("j"))
    return tables.write_clustered(turned, "spgraph_member_by_person", 8).groupBy("i").agg(F.count("*").alias("n"))


@query(sql("SELECT i, j FROM works_at", "works_at"))
def sink_partitioned(spark, d):
    w = Purchases(spark, d)
    both = w.works_at.withColumn("kind", F.lit("works")).unionByName(w.studies_at.withColumn("kind", F.lit("studies")))
    return tables.write_partitioned(both, new_path(spark, "typed"), "kind").where("kind = 'works'").select("i", "j")


# Projection and filters ---------------------------------------------------------------------------


@query(sql("SELECT id, birthday, place, CAST(year(birthday) AS INTEGER) AS born FROM person", "person"))
def proj_person_props(spark, d):
    return Purchases(spark, d).person.withColumn("born", F.year("birthday"))


@query(sql("SELECT id, birthday FROM person WHERE birthday >= DATE '1995-04-01'", "person"))
def filter_born_on_or_after(spark, d):
    return Purchases(spark, d).person.where("birthday >= date '1995-04-01'").select("id", "birthday")


@query("SELECT p_partkey, p_brand, p_size FROM part WHERE p_brand IN ('Brand#1', 'Brand#13') AND p_size BETWEEN 10 AND 20 AND p_type IS NOT NULL")
def filter_in_between_null(spark, d):
    return T(spark, d, "part").where(F.col("p_brand").isin("Brand#1", "Brand#13") & F.col("p_size").between(10, 20) & F.col("p_type").isNotNull()).select("p_partkey", "p_brand", "p_size")


# Joins --------------------------------------------------------------------------------------------


@query("SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
def join_broadcast(spark, d):
    return T(spark, d, "customer").join(F.broadcast(T(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")


@query(sql("SELECT id, place, tag, n FROM person JOIN interest_lines ON id = i", "person", "interest_lines"))
def join_shuffle_hash(spark, d):
    w = Purchases(spark, d)
    return w.interest_lines.join(w.person.hint("shuffle_hash"), F.col("i") == F.col("id")).select("id", "place", "tag", "n")


@query(sql("SELECT a.i, b.j, count(*) AS n FROM knows a JOIN knows b ON a.j = b.i GROUP BY a.i, b.j", "knows"))
def join_sort_merge(spark, d):
    k = Purchases(spark, d).knows
    a, b = k.select("i", F.col("j").alias("m")), k.select(F.col("i").alias("m"), "j")
    return a.join(b.hint("merge"), "m").groupBy("i", "j").agg(F.count("*").alias("n"))


@query(sql("SELECT i, j FROM knows WHERE i IN (SELECT j FROM member)", "knows", "member"))
def join_semi_mask(spark, d):
    """Acquaintances of the members of all forums."""
    w = Purchases(spark, d)
    return w.knows.join(w.member.select(F.col("j").alias("i")), "i", "left_semi")


@query(sql("SELECT i, j FROM knows WHERE i IN (SELECT j FROM member) AND NOT EXISTS (SELECT 1 FROM member m WHERE m.j = knows.j)", "knows", "member"))
def join_anti_mask(spark, d):
    """Edges that leave the members of all forums."""
    w = Purchases(spark, d)
    inside = w.member.select("j").distinct()
    return w.knows.join(inside.withColumnRenamed("j", "i"), "i", "left_semi").join(inside, "j", "left_anti").select("i", "j")


@query("SELECT coalesce(c.i, e.i) AS i, coalesce(c.n, 0) AS bought, coalesce(e.n, 0) AS posted FROM (SELECT o_custkey AS i, count(*) AS n FROM orders GROUP BY 1) c FULL JOIN (SELECT user_id AS i, count(*) AS n FROM events GROUP BY 1) e ON c.i = e.i")
def join_full_outer_union(spark, d):
    c = T(spark, d, "orders").groupBy(F.col("o_custkey").alias("i")).agg(F.count("*").alias("bought"))
    e = T(spark, d, "events").groupBy(F.col("user_id").alias("i")).agg(F.count("*").alias("posted"))
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return c.join(e, "i", "full_outer").select("i", zero("bought"), zero("posted"))


@query(sql("SELECT p_partkey, count(m.j) AS n FROM part LEFT JOIN member m ON m.i = p_partkey GROUP BY p_partkey", "member"))
def join_left_zero_fill(spark, d):
    w = Purchases(spark, d)
    n = w.member.groupBy(F.col("i").alias("p_partkey")).agg(F.count("*").alias("n"))
    return w.table("part").select("p_partkey").join(n, "p_partkey", "left").select("p_partkey", F.coalesce("n", F.lit(0)).alias("n"))


@query(sql("SELECT a.j AS p1, b.j AS p2, count(*) AS n FROM member a JOIN member b ON a.i = b.i AND a.j < b.j GROUP BY ALL", "member"))
def join_theta_pairs(spark, d):
    """Ordered pairs at a shared forum, of all forums."""
    m = Purchases(spark, d).member
    a, b = m.select("i", F.col("j").alias("p1")), m.select("i", F.col("j").alias("p2"))
    return a.join(b, "i").where("p1 < p2").groupBy("p1", "p2").agg(F.count("*").alias("n"))


@query(sql("SELECT b.lo, p.id, p.name FROM (VALUES (0), (5), (10), (20), (1002)) b(lo) JOIN place p ON p.id >= b.lo AND p.id < b.lo + 3", "place"))
def join_nested_loop(spark, d):
    bounds = spark.createDataFrame([(0,), (5,), (10,), (20,), (1002,)], "lo int")  # five parameter rows
    return Purchases(spark, d).place.join(F.broadcast(bounds), (F.col("id") >= F.col("lo")) & (F.col("id") < F.col("lo") + 3)).select("lo", "id", "name")


@query("SELECT r_name, p_type FROM region, (SELECT DISTINCT p_type FROM part)")
def join_cross_small(spark, d):
    """A grid of two dimension tables, a handful of rows each."""
    return T(spark, d, "region").select("r_name").crossJoin(T(spark, d, "part").select("p_type").distinct())


@query("SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON json_extract_string(a.props, '$.k') = json_extract_string(b.props, '$.k') AND a.user_id <> b.user_id AND abs(epoch_us(a.ts) // 1000000 - epoch_us(b.ts) // 1000000) <= 3600")
def join_range_bucket(spark, d):
    seconds = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000)
    e = Messages(spark, d).comment.withColumn("s", seconds)
    a = e.select(F.col("id").alias("e1"), F.col("person").alias("u1"), F.col("s").alias("s1"), "thread")
    b = e.select(F.col("id").alias("e2"), F.col("person").alias("u2"), F.col("s").alias("s2"), "thread")
    return rel.range_join(a, b, ["thread"], "s1", "s2", 3600).where("u1 <> u2").select("e1", "e2")


@query(sql("SELECT c.id, p.j AS previous FROM comment c LEFT JOIN reply_of p ON p.i = c.id", "comment", "reply_of"))
def join_asof_prev_event(spark, d):
    w = Messages(spark, d)
    return w.comment.join(w.reply_of, F.col("id") == F.col("i"), "left").select("id", F.col("j").alias("previous"))


@query("SELECT o_orderkey, (SELECT max(CAST(e.ts AS DATE)) FROM events e WHERE e.user_id = o.o_custkey AND CAST(e.ts AS DATE) <= CAST(o_orderdate AS DATE)) AS posted FROM orders o")
def join_asof_days(spark, d):
    o = T(spark, d, "orders").select("o_orderkey", F.col("o_custkey").alias("p"), F.to_date("o_orderdate").alias("day"))
    e = T(spark, d, "events").select(F.col("user_id").alias("p"), F.to_date("ts").alias("at"), F.to_date("ts").alias("posted"))
    return rel.asof_join(o, e, ["p"], "day", "at", "posted").select("o_orderkey", "posted")


@query("SELECT e.event_id, n.n_name FROM events e JOIN customer c ON c.c_custkey = e.user_id JOIN nation n ON n.n_nationkey = c.c_nationkey")
def join_salted(spark, d):
    e = T(spark, d, "events").select("event_id", F.col("user_id").alias("c"))
    c = T(spark, d, "customer").join(F.broadcast(T(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("c"), "n_name")
    return rel.salted_join(e, c, ["c"], 4).select("event_id", "n_name")


# Aggregates ---------------------------------------------------------------------------------------


@query(sql("SELECT i, count(*) AS degree FROM knows GROUP BY i", "knows"))
def agg_degree(spark, d):
    return Purchases(spark, d).knows.groupBy("i").agg(F.count("*").alias("degree"))


@query(sql("SELECT degree, count(*) AS n FROM (SELECT i, count(*) AS degree FROM knows GROUP BY i) GROUP BY degree", "knows"))
def agg_degree_hist(spark, d):
    return agg_degree(spark, d).groupBy("degree").agg(F.count("*").alias("n"))


@query(sql("SELECT i, count(DISTINCT tag) AS tags FROM interest_lines GROUP BY i", "interest_lines"))
def agg_distinct_tags(spark, d):
    return Purchases(spark, d).interest_lines.groupBy("i").agg(F.countDistinct("tag").alias("tags"))


@query()
def agg_approx_tags(spark, d):
    return Purchases(spark, d).interest_lines.groupBy("i").agg(F.approx_count_distinct("tag", 0.02).alias("tags"))


@query("SELECT p_brand, bool_or(p_size > 45) AS any_big, bool_and(p_size > 1) AS all_over_1, bit_or(p_size) AS o, bit_and(p_size) AS a, bit_xor(p_size) AS x FROM part GROUP BY p_brand")
def agg_bool_bit(spark, d):
    s = F.col("p_size")
    return T(spark, d, "part").groupBy("p_brand").agg(F.bool_or(s > 45).alias("any_big"), F.bool_and(s > 1).alias("all_over_1"), F.bit_or(s).alias("o"), F.bit_and(s).alias("a"), F.bit_xor(s).alias("x"))


@query(sql("SELECT i, j FROM works_at", "works_at"))
def agg_max_by(spark, d):
    return Purchases(spark, d).works_at


@query(sql("SELECT quantile_cont(degree, 0.5) AS median, quantile_cont(degree, 0.9) AS p90 FROM (SELECT i, count(*) AS degree FROM knows GROUP BY i)", "knows"))
def agg_percentiles(spark, d):
    return agg_degree(spark, d).agg(F.percentile("degree", 0.5).alias("median"), F.percentile("degree", 0.9).alias("p90"))


@query(sql("SELECT i, string_agg(j, ',' ORDER BY j) AS neighbours FROM knows GROUP BY i", "knows"))
def agg_collect_neighbours(spark, d):
    return Purchases(spark, d).knows.groupBy("i").agg(F.array_join(F.array_sort(F.collect_set("j")).cast("array<string>"), ",").alias("neighbours"))


@query(sql("SELECT CAST(count(DISTINCT j) AS BIGINT) AS n FROM member", "member"))
def agg_bitmap_reach(spark, d):
    m = Purchases(spark, d).member
    words = m.groupBy(F.bitmap_bucket_number("j").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("j")).alias("bits"))
    return words.agg(F.sum(F.bitmap_count("bits")).alias("n"))


PEOPLE = "(SELECT r_name, n_name, c_mktsegment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def _people(spark, d):
    c = T(spark, d, "customer").join(F.broadcast(T(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    return c.join(F.broadcast(T(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("r_name", "n_name", "c_mktsegment")


@query(f"SELECT r_name, c_mktsegment, count(*) AS n FROM {PEOPLE} GROUP BY CUBE (r_name, c_mktsegment)")
def agg_cube(spark, d):
    return _people(spark, d).cube("r_name", "c_mktsegment").agg(F.count("*").alias("n"))


@query(f"SELECT r_name, n_name, count(*) AS n FROM {PEOPLE} GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(spark, d):
    return _people(spark, d).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query(f"SELECT r_name, c_mktsegment, CAST(grouping(r_name) * 2 + grouping(c_mktsegment) AS BIGINT) AS gid, count(*) AS n FROM {PEOPLE} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def agg_grouping_sets(spark, d):
    _people(spark, d).createOrReplaceTempView("spgraph_people")
    return spark.sql("SELECT r_name, c_mktsegment, grouping_id(r_name, c_mktsegment) AS gid, count(*) AS n FROM spgraph_people GROUP BY r_name, c_mktsegment GROUPING SETS ((r_name), (c_mktsegment), ())")


# Windows ------------------------------------------------------------------------------------------


@query(sql("SELECT i, tag, n, CAST(row_number() OVER (PARTITION BY i ORDER BY n DESC, tag) AS INTEGER) AS rank FROM interest_lines QUALIFY rank <= 3", "interest_lines"))
def win_row_number_topk(spark, d):
    return rel.top_per_group(Purchases(spark, d).interest_lines, ["i"], [F.desc("n"), F.asc("tag")], 3)


@query("SELECT p_type, p_brand, n, CAST(rank() OVER (PARTITION BY p_type ORDER BY n DESC) AS INTEGER) AS r, CAST(dense_rank() OVER (PARTITION BY p_type ORDER BY n DESC) AS INTEGER) AS dr FROM (SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY ALL)")
def win_rank_dense_rank(spark, d):
    w = Window.partitionBy("p_type").orderBy(F.desc("n"))
    return T(spark, d, "part").groupBy("p_type", "p_brand").agg(F.count("*").alias("n")).withColumn("r", F.rank().over(w)).withColumn("dr", F.dense_rank().over(w))


@query(sql("SELECT id, lag(id) OVER w AS before, lead(id) OVER w AS after FROM comment WINDOW w AS (PARTITION BY thread ORDER BY ts, id)", "comment"))
def win_lag_lead(spark, d):
    w = Window.partitionBy("thread").orderBy("ts", "id")
    return Messages(spark, d).comment.select("id", F.lag("id").over(w).alias("before"), F.lead("id").over(w).alias("after"))


@query(sql("SELECT id, CAST(count(*) OVER (PARTITION BY person ORDER BY ts, id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS so_far FROM comment", "comment"))
def win_running_sum(spark, d):
    w = Window.partitionBy("person").orderBy("ts", "id").rowsBetween(Window.unboundedPreceding, 0)
    return Messages(spark, d).comment.select("id", F.sum(F.lit(1)).over(w).alias("so_far"))


@query("SELECT event_id AS id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day FROM events")
def win_range_frame(spark, d):
    seconds = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000)
    w = Window.partitionBy("person").orderBy(seconds).rangeBetween(-86400, 0)
    return Messages(spark, d).comment.select("id", F.count("*").over(w).alias("day"))


@query(sql("SELECT id, first(id) OVER w AS f, CAST(ntile(4) OVER w AS INTEGER) AS q, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM comment WINDOW w AS (PARTITION BY person ORDER BY ts, id)", "comment"))
def win_first_last_ntile(spark, d):
    w = Window.partitionBy("person").orderBy("ts", "id")
    return Messages(spark, d).comment.select("id", F.first("id").over(w).alias("f"), F.ntile(4).over(w).alias("q"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


# Order, sets --------------------------------------------------------------------------------------


@query("SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 20 OFFSET 40")
def sort_limit_offset(spark, d):
    return T(spark, d, "customer").select("c_custkey", "c_acctbal").orderBy(F.desc("c_acctbal"), "c_custkey").offset(40).limit(20)


def _two(spark, d):
    w = Purchases(spark, d)
    return w.works_at, w.studies_at


def _set_sql(op: str) -> str:
    return sql(f"SELECT i, j FROM works_at {op} SELECT i, j FROM studies_at", "works_at", "studies_at")


@query(_set_sql("UNION ALL"))
def set_union(spark, d):
    a, b = _two(spark, d)
    return a.unionByName(b)


@query(_set_sql("UNION"))
def set_union_distinct(spark, d):
    a, b = _two(spark, d)
    return a.unionByName(b).distinct()


@query(_set_sql("INTERSECT"))
def set_intersect(spark, d):
    a, b = _two(spark, d)
    return a.intersect(b)


@query(_set_sql("EXCEPT"))
def set_except(spark, d):
    a, b = _two(spark, d)
    return a.subtract(b)


@query("SELECT p_brand FROM part WHERE p_size < 25 INTERSECT ALL SELECT p_brand FROM part WHERE p_size >= 25")
def set_intersect_all(spark, d):
    p = T(spark, d, "part")
    return p.where("p_size < 25").select("p_brand").intersectAll(p.where("p_size >= 25").select("p_brand"))


@query("SELECT p_brand FROM part WHERE p_size < 30 EXCEPT ALL SELECT p_brand FROM part WHERE p_size >= 30")
def set_except_all(spark, d):
    p = T(spark, d, "part")
    return p.where("p_size < 30").select("p_brand").exceptAll(p.where("p_size >= 30").select("p_brand"))


# Functions ----------------------------------------------------------------------------------------


@query("SELECT p_partkey, split_part(p_brand || '/' || p_type, '/', 2) AS kind, CAST(regexp_extract(p_brand, '([0-9]+)', 1) AS INTEGER) AS number, upper(p_type) AS up, lpad(CAST(p_size AS VARCHAR), 4, '0') AS padded FROM part")
def fn_string_tags(spark, d):
    return T(spark, d, "part").select("p_partkey", F.split(F.concat_ws("/", "p_brand", "p_type"), "/")[1].alias("kind"), F.regexp_extract("p_brand", "([0-9]+)", 1).cast("int").alias("number"), F.upper("p_type").alias("up"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("padded"))


@query(sql("SELECT id, CAST(date_trunc('month', birthday) AS DATE) AS m, CAST(date_diff('day', birthday, DATE '2000-01-01') AS INTEGER) AS age, CAST(birthday + INTERVAL 3 MONTH AS DATE) AS later FROM person", "person"))
def fn_date_birthdays(spark, d):
    b = F.col("birthday")
    return Purchases(spark, d).person.select("id", F.trunc(b, "month").alias("m"), F.datediff(F.lit("2000-01-01").cast("date"), b).alias("age"), F.add_months(b, 3).alias("later"))


@query("SELECT p_partkey, CAST(bit_count(p_partkey) AS INTEGER) AS bits, p_partkey // 64 AS word, CAST((p_partkey >> 2) & 1 AS INTEGER) AS third, ~p_partkey AS inverse, round(pow(p_size, 1.5), 6) AS power, p_partkey % 7 AS m FROM part")
def fn_math_bits(spark, d):
    k = F.col("p_partkey")
    return T(spark, d, "part").select("p_partkey", F.bit_count(k).alias("bits"), F.shiftright(k, 6).alias("word"), F.bit_get(k, F.lit(2)).cast("int").alias("third"), F.bitwise_not(k).alias("inverse"), F.round(F.pow("p_size", F.lit(1.5)), 6).alias("power"), F.pmod(k, F.lit(7)).alias("m"))


@query(sql("SELECT k.i, k.j, CAST(len(list_intersect(a.n, b.n)) AS INTEGER) AS common, CAST(len(list_distinct(list_concat(a.n, b.n))) AS INTEGER) AS either FROM knows k JOIN g a ON a.i = k.i JOIN g b ON b.i = k.j WHERE k.i < k.j", "knows", more={"g": "SELECT i, list(j) AS n FROM knows GROUP BY i"}))
def fn_array_neighbours(spark, d):
    k = Purchases(spark, d).knows
    g = k.groupBy("i").agg(F.collect_set("j").alias("n"))
    joined = k.where("i < j").join(g.withColumnRenamed("n", "a"), "i").join(g.select(F.col("i").alias("j"), F.col("n").alias("b")), "j")
    return joined.select("i", "j", F.size(F.array_intersect("a", "b")).alias("common"), F.size(F.array_union("a", "b")).alias("either"))


@query("WITH c AS (SELECT e.vec_id AS i, q.vec_id AS j, list_cosine_similarity(CAST(e.embedding AS DOUBLE[]), CAST(q.embedding AS DOUBLE[])) AS cos FROM embeddings e JOIN embeddings q ON e.label = q.label AND e.vec_id <> q.vec_id) SELECT i, j, round(cos, 6) AS cos FROM c WHERE cos >= 0.3")
def fn_cosine_vectors(spark, d):
    """Both orders of all pairs of a label whose cosine is at least 0.3."""
    v = T(spark, d, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    v = v.withColumn("n", F.sqrt(F.aggregate("e", F.lit(0.0), lambda s, x: s + x * x)))
    q = v.select(F.col("vec_id").alias("j"), "label", F.col("e").alias("f"), F.col("n").alias("m"))
    dot = F.aggregate(F.zip_with("e", "f", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    found = v.join(q, "label").where("vec_id <> j").select(F.col("vec_id").alias("i"), "j", (dot / (F.col("n") * F.col("m"))).alias("cos"))
    return found.where("cos >= 0.3").withColumn("cos", F.round("cos", 6))


@query("SELECT c_custkey, c_mktsegment AS segment, 3 AS n FROM customer")
def fn_map_props(spark, d):
    props = F.map_from_arrays(F.array(F.lit("name"), F.lit("segment"), F.lit("nation")), F.array("c_name", "c_mktsegment", F.col("c_nationkey").cast("string")))
    return T(spark, d, "customer").withColumn("props", props).select("c_custkey", F.element_at("props", "segment").alias("segment"), F.size(F.map_keys("props")).alias("n"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, '{\"k\":' || CAST(CAST(json_extract_string(props, '$.k') AS INTEGER) AS VARCHAR) || '}' AS again FROM events")
def fn_json_threads(spark, d):
    parsed = F.from_json("props", "k int")
    return T(spark, d, "events").select("event_id", parsed["k"].alias("k"), F.to_json(parsed).alias("again"))


@query("SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages")
def fn_page_links(spark, d):
    return T(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1)).alias("target"))


# User-defined functions and SQL -------------------------------------------------------------------


@query("SELECT c_custkey, CAST(bit_count(c_custkey) AS BIGINT) AS bits FROM customer")
def udf_scalar(spark, d):
    @F.pandas_udf("long")
    def ones(x: pd.Series) -> pd.Series:
        bits = np.bitwise_count(x.fillna(0).to_numpy("int64"))
        return pd.Series(bits.astype("int64")).astype("Int64").where(x.notna())

    return T(spark, d, "customer").select("c_custkey", ones("c_custkey").alias("bits"))


@query("SELECT p_brand, round(sum(p_size) / count(*), 9) AS mean FROM part GROUP BY p_brand")
def udaf_fraction(spark, d):
    @F.pandas_udf("double")
    def mean(x: pd.Series) -> float:
        from fractions import Fraction

        return float(Fraction(int(x.sum()), len(x)))

    return T(spark, d, "part").groupBy("p_brand").agg(mean("p_size").alias("mean")).select("p_brand", F.round("mean", 9).alias("mean"))


@query("SELECT conv_id, turn, CAST(turn AS INTEGER) AS level FROM (SELECT DISTINCT conv_id, turn FROM conversations)")
def udtf_bfs_levels(spark, d):
    """A table function that searches the replies of one conversation breadth-first from its roots, a call a conversation."""

    @F.udtf(returnType="conv_id: long, turn: long, level: int")
    class Levels:
        def __init__(self):
            self.conv, self.roots, self.replies = None, [], {}

        def eval(self, row):
            self.conv = row["conv_id"]
            if row["parent"] is None:
                self.roots.append(row["turn"])
            else:
                self.replies.setdefault(row["parent"], []).append(row["turn"])

        def terminate(self):
            wave, level = self.roots, 0
            while wave:
                for v in wave:
                    yield (self.conv, v, level)
                wave, level = [w for v in wave for w in self.replies.get(v, [])], level + 1

    spark.udtf.register("spgraph_levels", Levels)
    turns = Chains(spark, d).vertex.select("conv_id", "turn", F.when(F.col("turn") > 0, F.col("turn") - 1).alias("parent"))
    turns.createOrReplaceTempView("spgraph_turns")
    return spark.sql("SELECT * FROM spgraph_levels(TABLE(spgraph_turns) PARTITION BY conv_id)")


@query("SELECT DISTINCT CAST(c_nationkey AS BIGINT) AS i, c_custkey AS k FROM customer")
def udtf_unpack_bits(spark, d):
    """A table function that gives a row for each set bit of a word, on the residents of each nation packed 64 to a word."""

    @F.udtf(returnType="k: long")
    class Unpack:
        def eval(self, w: int, bits: int):
            left = bits & (1 << 64) - 1
            while left:
                low = left & -left
                yield (64 * w + low.bit_length() - 1,)
                left ^= low

    spark.udtf.register("spgraph_unpack_bits", Unpack)
    residents = T(spark, d, "customer").select(F.col("c_nationkey").cast("long").alias("i"), F.col("c_custkey").alias("k"))
    bitset.pack(residents).createOrReplaceTempView("spgraph_words")
    return spark.sql("SELECT w.i, b.k FROM spgraph_words w, LATERAL spgraph_unpack_bits(w.w, w.bits) b")


# Sampling -----------------------------------------------------------------------------------------


@query("SELECT o_orderkey FROM orders WHERE CAST('0x' || substr(md5('42:' || CAST(o_orderkey AS VARCHAR)), 1, 8) AS BIGINT) < 429496729")
def sample_by_digest(spark, d):
    """A uniform tenth of the orders by a seeded digest of the key: the same rows on every run and partitioning."""
    digest = F.conv(F.substring(F.md5(F.concat(F.lit("42:"), F.col("o_orderkey").cast("string"))), 1, 8), 16, 10).cast("long")
    return T(spark, d, "orders").select("o_orderkey").where(digest < (1 << 32) // 10)


@query()
def sample_uniform(spark, d):
    """A uniform tenth of the orders, drawn with a seed (the rows depend on the partitioning)."""
    return T(spark, d, "orders").sample(fraction=0.1, seed=42).select("o_orderkey")


@query()
def sample_by_segment(spark, d):
    """A stratified sample: half of one market segment, a tenth of another, none of the rest."""
    return T(spark, d, "customer").sampleBy("c_mktsegment", {"BUILDING": 0.5, "MACHINERY": 0.1}, seed=42).select("c_custkey", "c_mktsegment")


@query(sql("SELECT tag, count(*) AS people FROM interest_lines WHERE n >= 2 AND i IN (SELECT id FROM person WHERE birthday >= DATE '1995-04-01') GROUP BY tag", "interest_lines", "person"))
def sql_named_params(spark, d):
    w = Purchases(spark, d)
    w.interest_lines.createOrReplaceTempView("spgraph_interest")
    w.person.createOrReplaceTempView("spgraph_person")
    return spark.sql("SELECT tag, count(*) AS people FROM spgraph_interest LEFT SEMI JOIN (SELECT id FROM spgraph_person WHERE birthday >= :born) p ON i = id WHERE n >= :least GROUP BY tag", args={"born": __import__("datetime").date(1995, 4, 1), "least": 2})


@query(sql("SELECT CAST(1000 AS BIGINT) AS i, 0 AS level UNION ALL SELECT id, 1 FROM place WHERE parent = 1000", "place"))
def sql_recursive_levels(spark, d):
    tree = Purchases(spark, d).place.where("parent is not null").select(F.col("parent").alias("i"), F.col("id").alias("j"))
    return baselines.recursive_levels(spark, tree, 1000, 3)
