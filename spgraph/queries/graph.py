"""Elements of the worlds, building blocks and the four workloads."""

from __future__ import annotations

import datetime

from pyspark.sql import functions as F

from spgraph import baselines, components, relabel, workloads
from spgraph.functions import semiring as sr
from spgraph.operators import bitset, centrality, traverse
from spgraph.queries.registry import query, sql
from spgraph.sources.worlds import Chains, Messages, Purchases, Texts, Vectors
from spgraph.storage import materialize

BORN = datetime.date(1995, 4, 1)
BFS_SOURCE, BRAND = 1, "Brand#13"


# Elements -----------------------------------------------------------------------------------------


@query(sql("SELECT i, j FROM knows", "knows"))
def knows_edges(spark, d):
    return Purchases(spark, d).knows


@query(sql("SELECT i, j FROM mknows", "mknows"))
def knows_edges_messages(spark, d):
    return Messages(spark, d).knows


@query(sql("SELECT id, birthday, place FROM person", "person"))
def person_vertices(spark, d):
    return Purchases(spark, d).person


@query(sql("SELECT i, tag, n FROM interest_lines", "interest_lines"))
def interest_edges(spark, d):
    return Purchases(spark, d).interest_lines


@query(sql("SELECT i, j FROM member", "member"))
def forum_member_edges(spark, d):
    return Purchases(spark, d).member


@query(sql("SELECT i, j FROM reply_of", "reply_of"))
def reply_edges(spark, d):
    return Messages(spark, d).reply_of


@query(sql("SELECT id, name, parent FROM place", "place"))
def place_tree(spark, d):
    return Purchases(spark, d).place


@query(sql("SELECT i, j, 'works' AS kind FROM works_at UNION ALL SELECT i, j, 'studies' FROM studies_at", "works_at", "studies_at"))
def organisation_edges(spark, d):
    w = Purchases(spark, d)
    return w.works_at.withColumn("kind", F.lit("works")).unionByName(w.studies_at.withColumn("kind", F.lit("studies")))


@query(
    sql(
        """SELECT kind, element, CAST(n AS BIGINT) AS n FROM s UNION ALL SELECT kind, 'total', CAST(sum(n) AS BIGINT) FROM s GROUP BY kind""",
        "knows",
        "member",
        "interest_lines",
        "person",
        "place",
        "organisation",
        more={
            "s": """SELECT 'vertex' AS kind, 'person' AS element, count(*) AS n FROM person UNION ALL SELECT 'vertex', 'place', count(*) FROM place
              UNION ALL SELECT 'vertex', 'organisation', count(*) FROM organisation UNION ALL SELECT 'vertex', 'forum', count(*) FROM part
              UNION ALL SELECT 'edge', 'knows', count(*) FROM knows UNION ALL SELECT 'edge', 'member', count(*) FROM member
              UNION ALL SELECT 'edge', 'interest', count(*) FROM interest_lines"""
        },
    )
)
def graph_stats(spark, d):
    w = Purchases(spark, d)
    return workloads.graph_stats(w, {"person": w.person, "place": w.place, "organisation": w.organisation, "forum": w.table("part")}, {"knows": w.knows, "member": w.member, "interest": w.interest()})


@query(
    sql(
        """SELECT kind, element, CAST(n AS BIGINT) AS n FROM s UNION ALL SELECT kind, 'total', CAST(sum(n) AS BIGINT) FROM s GROUP BY kind""",
        "comment",
        "reply_of",
        "mknows",
        more={
            "s": """SELECT 'vertex' AS kind, 'person' AS element, count(DISTINCT person) AS n FROM comment UNION ALL SELECT 'vertex', 'comment', count(*) FROM comment
              UNION ALL SELECT 'edge', 'knows', count(*) FROM mknows UNION ALL SELECT 'edge', 'reply_of', count(*) FROM reply_of
              UNION ALL SELECT 'edge', 'creator', count(*) FROM comment"""
        },
    )
)
def graph_stats_messages(spark, d):
    """Vertices and edges of the message graph by type, and totals."""
    w = Messages(spark, d)
    return workloads.graph_stats(w, {"person": w.person, "comment": w.comment}, {"knows": w.knows, "reply_of": w.reply_of, "creator": w.creator})


@query(sql("SELECT e1.vec_id AS i, e2.vec_id AS j FROM embeddings e1 JOIN embeddings e2 ON e1.label = e2.label AND e1.vec_id < e2.vec_id WHERE round(list_cosine_similarity(CAST(e1.embedding AS DOUBLE[]), CAST(e2.embedding AS DOUBLE[])), 9) >= 0.3"))
def near_vectors(spark, d):
    return Vectors(spark, d).near(0.3).select("i", "j")


@query(sql("SELECT doc_id AS i, first AS j FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY md5(trim(lower(regexp_replace(text, '\\s+', ' ', 'g'))))) AS first FROM documents) WHERE doc_id <> first"))
def same_text_edges(spark, d):
    return Texts(spark, d).same_text


# Relabelling --------------------------------------------------------------------------------------


@query(sql("SELECT id AS sparse_id, row_number() OVER (ORDER BY id) - 1 AS dense_id FROM (SELECT DISTINCT user_id AS id FROM events)"))
def relabel_sorted(spark, d):
    return relabel.dense_ids(Messages(spark, d).person, "id")


@query(sql("SELECT count(*) AS n, CAST(count(*) - 1 AS BIGINT) AS largest, count(DISTINCT user_id) AS ids FROM (SELECT DISTINCT user_id FROM events)"))
def relabel_hash_bijection(spark, d):
    made = relabel.dense_ids(Messages(spark, d).person, "id", order="hash")
    return made.agg(F.countDistinct("dense_id").alias("n"), F.max("dense_id").alias("largest"), F.countDistinct("sparse_id").alias("ids"))


@query(sql("SELECT a.r AS i, b.r AS j FROM mknows k JOIN r a ON k.i = a.id JOIN r b ON k.j = b.id", "mknows", more={"r": "SELECT id, row_number() OVER (ORDER BY id) - 1 AS r FROM (SELECT DISTINCT user_id AS id FROM events)"}))
def relabel_encoded_edges(spark, d):
    w = Messages(spark, d)
    return relabel.encode(w.knows, relabel.dense_ids(w.person, "id"))


@query(sql("SELECT i, j FROM mknows", "mknows"))
def relabel_round_trip(spark, d):
    w = Messages(spark, d)
    ids = relabel.dense_ids(w.person, "id")
    dense = relabel.encode(w.knows, ids)
    return relabel.decode(relabel.decode(dense, ids, "i"), ids, "j")


# Searches -----------------------------------------------------------------------------------------

BFS = {"b(i, level) USING KEY (i)": f"(SELECT CAST({BFS_SOURCE} AS BIGINT), 0 UNION SELECT k.j, min(b.level) + 1 FROM b JOIN knows k ON k.i = b.i WHERE NOT EXISTS (SELECT 1 FROM recurring.b r WHERE r.i = k.j) GROUP BY k.j)"}
BFS_SQL = sql("SELECT i, level FROM b", "knows", more=BFS, recursive=True)


def _bfs(spark, d, **how):
    w = Purchases(spark, d).load("knows")
    return traverse.bfs(w.knows, spark.createDataFrame([(BFS_SOURCE,)], "i long"), **how)


@query(BFS_SQL)
def bfs_levels(spark, d):
    return _bfs(spark, d)


@query(BFS_SQL)
def bfs_push(spark, d):
    return _bfs(spark, d, direction="push")


@query(BFS_SQL)
def bfs_pull(spark, d):
    return _bfs(spark, d, direction="pull")


@query(BFS_SQL)
def bfs_auto(spark, d):
    return _bfs(spark, d, direction="auto")


@query(sql("SELECT s.name AS semiring, c.n AS reached FROM (SELECT unnest(['lor.land', 'lor.first', 'lor.second', 'any.pair', 'bor.second']) AS name) s, (SELECT count(*) AS n FROM b) c", "knows", more=BFS, recursive=True))
def reach_five_semirings(spark, d):
    w = Purchases(spark, d).load("knows")
    one = spark.createDataFrame([(BFS_SOURCE,)], "i long")
    parts = [traverse.bfs(w.knows, one, sr=s).agg(F.count("*").alias("reached")).select(F.lit(s.name).alias("semiring"), "reached") for s in (sr.lor_land, sr.lor_first, sr.lor_second, sr.any_pair)]
    seen, _ = bitset.search(w.knows, one.select("i", F.lit(0).cast("long").alias("k")))
    out = seen.agg(F.count("*").alias("reached")).select(F.lit("bor.second").alias("semiring"), "reached")
    for p in parts:
        out = out.unionByName(p)
    return out


SOURCES3 = "SELECT id AS i FROM person WHERE place = 3"
MSBFS = {"n3": SOURCES3, "b(src, i, level) USING KEY (src, i)": "(SELECT i, i, 0 FROM n3 UNION SELECT b.src, k.j, min(b.level) + 1 FROM b JOIN knows k ON k.i = b.i WHERE b.level < %d AND NOT EXISTS (SELECT 1 FROM recurring.b r WHERE r.src = b.src AND r.i = k.j) GROUP BY b.src, k.j)"}


def _msbfs_sql(body: str, depth: int = 1000) -> str:
    return sql(body, "knows", "person", more={k: v.replace("%d", str(depth)) for k, v in MSBFS.items()}, recursive=True)


def _nation3(w: Purchases):
    return w.person.where("place = 3").select(F.col("id").alias("i"))


@query(_msbfs_sql("SELECT src, i, level FROM b"))
def msbfs_boolean(spark, d):
    w = Purchases(spark, d).load("knows")
    return traverse.msbfs(w.knows, _nation3(w))


@query(_msbfs_sql("SELECT src, i, level FROM b", 3))
def msbfs_columns(spark, d):
    w = Purchases(spark, d).load("knows")
    return traverse.msbfs(w.knows, _nation3(w), max_level=3, orient="columns")


@query(_msbfs_sql("SELECT src, i, level FROM b", 2))
def msbfs_bounded(spark, d):
    w = Purchases(spark, d).load("knows")
    return traverse.msbfs(w.knows, _nation3(w), max_level=2)


@query(_msbfs_sql("SELECT p.id AS i, CAST(count(b.src) AS BIGINT) AS reach, CAST(coalesce(sum(b.level), 0) AS BIGINT) AS dist_sum FROM person p LEFT JOIN b ON p.id = b.i GROUP BY p.id"))
def msbfs_bitwise(spark, d):
    w = Purchases(spark, d).load("knows")
    return bitset.msbfs(w.knows, w.person.select(F.col("id").alias("i")), _nation3(w))[0]


@query(_msbfs_sql("SELECT p.id AS i, CAST(count(b.src) AS BIGINT) AS reach, CAST(coalesce(sum(b.level), 0) AS BIGINT) AS dist_sum FROM person p LEFT JOIN b ON p.id = b.i GROUP BY p.id"))
def msbfs_bitwise_blocks(spark, d):
    w = Purchases(spark, d).load("knows")
    return bitset.msbfs(w.knows, w.person.select(F.col("id").alias("i")), _nation3(w), block_words=1)[0]


# Components ---------------------------------------------------------------------------------------

COMPONENTS = sql(
    "SELECT i AS v, c AS comp FROM b",
    "knows",
    more={"b(i, c) USING KEY (i)": "(SELECT c_custkey, c_custkey FROM customer UNION SELECT k.j, min(b.c) FROM b JOIN knows k ON k.i = b.i JOIN recurring.b r ON r.i = k.j WHERE b.c < r.c GROUP BY k.j)"},
    recursive=True,
)


@query(COMPONENTS)
def components_hook(spark, d):
    w = Purchases(spark, d)
    return components.hook_shortcut(w.knows, w.person.select(F.col("id").alias("v")))


@query(COMPONENTS)
def components_label(spark, d):
    w = Purchases(spark, d)
    return components.label_spread(w.knows, w.person.select(F.col("id").alias("v")))


@query(sql("SELECT conv_id, CAST(count(*) AS BIGINT) AS vertices, CAST(conv_id * 1000 + min(turn) AS BIGINT) AS comp FROM (SELECT DISTINCT conv_id, turn FROM conversations) GROUP BY conv_id"))
def components_conversations(spark, d):
    w = Chains(spark, d)
    found = components.hook_shortcut(w.reply_of, w.vertex.select("v"))
    return found.join(w.vertex, "v").groupBy("conv_id").agg(F.count("*").alias("vertices"), F.min("comp").alias("comp"))


@query(sql("SELECT conv_id * 1000 + turn AS i, CAST(turn - first AS INTEGER) AS level FROM (SELECT DISTINCT conv_id, turn, min(turn) OVER (PARTITION BY conv_id) AS first FROM conversations)"))
def chain_depths(spark, d):
    """Directed search: from each first turn along the edges' reverse."""
    w = Chains(spark, d)
    down = w.reply_of.select(F.col("j").alias("i"), F.col("i").alias("j"))
    roots = w.vertex.groupBy("conv_id").agg(F.min("v").alias("i")).select("i")
    return traverse.bfs(down, roots)


# Fewest hops over frequent contact ------------------------------------------------------------------

PAIRS = [(0, 3, 10), (1, 3, 17), (2, 5, 5), (3, 1, 120), (4, 8, 999999), (5, 20, 77)]


def _pairs(spark):
    return spark.createDataFrame(PAIRS, "pair int, v1 long, v2 long")


def _path_sql(edges: str, *parts: str, x: int) -> str:
    values = ", ".join(f"({p}, CAST({a} AS BIGINT), CAST({b} AS BIGINT))" for p, a, b in PAIRS)
    more = {
        "pairs": f"SELECT * FROM (VALUES {values}) t(pair, v1, v2)",
        "e": f"MATERIALIZED ({edges})",
        "b(src, i, level) USING KEY (src, i)": "(SELECT DISTINCT v1, v1, 0 FROM pairs UNION SELECT b.src, k.j, min(b.level) + 1 FROM b JOIN e k ON k.i = b.i WHERE NOT EXISTS (SELECT 1 FROM recurring.b r WHERE r.src = b.src AND r.i = k.j) GROUP BY b.src, k.j)",
    }
    return sql(f"SELECT p.v1 AS p1, p.v2 AS p2, {x} AS x, CAST(coalesce(b.level, -1) AS INTEGER) AS hops FROM pairs p LEFT JOIN b ON b.src = p.v1 AND b.i = p.v2", *parts, more=more, recursive=True)


def _mutual(x: int) -> str:
    return f"SELECT a.i, a.j FROM mreplies a JOIN mreplies b ON a.i = b.j AND a.j = b.i WHERE a.x > {x} AND b.x > {x}"


def _paths(spark, d, x, strategy="materialize"):
    found = workloads.contact_distances(Messages(spark, d).load("knows"), _pairs(spark), x, strategy)
    return found.select(F.col("v1").alias("p1"), F.col("v2").alias("p2"), F.lit(x).alias("x"), "hops")


@query(sql("SELECT i, j, CAST(x AS BIGINT) AS x FROM mreplies", "mreplies"))
def reply_counts(spark, d):
    return workloads.reply_counts(Messages(spark, d))


@query(sql("SELECT i, j, CAST(x AS BIGINT) AS x FROM replies", "replies"))
def reply_counts_unmasked(spark, d):
    return workloads.reply_counts(Messages(spark, d), masked=False)


@query(sql(_mutual(0), "mreplies"))
def mutual_threshold_edges(spark, d):
    return workloads.mutual_edges(Messages(spark, d), 0)


@query(_path_sql("SELECT i, j FROM mknows", "mknows", x=-1))
def path_unconstrained(spark, d):
    return _paths(spark, d, -1)


@query(_path_sql(_mutual(0), "mreplies", x=0))
def path_threshold_0(spark, d):
    return _paths(spark, d, 0)


@query(_path_sql(_mutual(1), "mreplies", x=1))
def path_threshold_1(spark, d):
    return _paths(spark, d, 1)


@query(_path_sql(_mutual(0), "mreplies", x=0))
def path_lazy(spark, d):
    return _paths(spark, d, 0, "lazy")


@query(_path_sql("SELECT i, j FROM knows", "knows", x=-1))
def path_purchases(spark, d):
    found = traverse.bidirectional_pairs(Purchases(spark, d).load("knows").knows, _pairs(spark))
    return found.select(F.col("v1").alias("p1"), F.col("v2").alias("p2"), F.lit(-1).alias("x"), "hops")


@query(_path_sql("SELECT i, j FROM knows", "knows", x=-1))
def path_unidirectional(spark, d):
    found = baselines.pairs_unidirectional(Purchases(spark, d).load("knows").knows, _pairs(spark))
    return found.select(F.col("v1").alias("p1"), F.col("v2").alias("p2"), F.lit(-1).alias("x"), "hops")


@query("SELECT CAST(3 AS BIGINT) AS p1, CAST(-5 AS BIGINT) AS p2, 0 AS x, -1 AS hops")
def path_no_route(spark, d):
    return workloads.frequent_contact_distance(Messages(spark, d), 3, -5, 0)


@query("SELECT CAST(3 AS BIGINT) AS p1, CAST(3 AS BIGINT) AS p2, 0 AS x, 0 AS hops")
def path_same_person(spark, d):
    return workloads.frequent_contact_distance(Messages(spark, d), 3, 3, 0)


# Largest community of an interest -------------------------------------------------------------------


def _communities_sql(born: str, least: int, k: int | None) -> str:
    more = {
        "iv": f"MATERIALIZED (SELECT tag, i FROM interest_lines WHERE n >= {least} AND i IN (SELECT id FROM person WHERE birthday >= DATE '{born}'))",
        "te": "MATERIALIZED (SELECT a.tag, k.i, k.j FROM knows k JOIN iv a ON a.i = k.i JOIN iv b ON b.i = k.j AND b.tag = a.tag)",
        "b(tag, i, c) USING KEY (tag, i)": "(SELECT tag, i, i FROM iv UNION SELECT b.tag, e.j, min(b.c) FROM b JOIN te e ON e.tag = b.tag AND e.i = b.i JOIN recurring.b r ON r.tag = b.tag AND r.i = e.j WHERE b.c < r.c GROUP BY b.tag, e.j)",
        "s": "SELECT tag, max(n) AS n FROM (SELECT tag, c, count(*) AS n FROM b GROUP BY tag, c) GROUP BY tag",
    }
    limit = "" if k is None else f" LIMIT {k}"
    return sql(f"SELECT t.tag AS tag_name, CAST(coalesce(s.n, 0) AS BIGINT) AS range FROM (SELECT DISTINCT tag FROM tagged) t LEFT JOIN s ON s.tag = t.tag ORDER BY range DESC, tag_name{limit}", "knows", "interest_lines", "person", more=more, recursive=True)


def _communities(spark, d, k, born, least, strategy="grouped"):
    return workloads.largest_interest_communities(Purchases(spark, d).load("knows", "interest_lines"), k, born, least, strategy)


@query(_communities_sql("1995-04-01", 1, 10))
def communities_top10(spark, d):
    return _communities(spark, d, 10, BORN, 1)


@query(_communities_sql("1995-04-01", 2, 10))
def communities_sparse(spark, d):
    return _communities(spark, d, 10, BORN, 2)


@query(_communities_sql("1997-06-01", 1, None))
def communities_all_tags(spark, d):
    return _communities(spark, d, None, datetime.date(1997, 6, 1), 1)


# Nearby similar pairs -------------------------------------------------------------------------------


def _pairs_sql(h: int, region: bool = False, k: int | None = 20) -> str:
    where = "SELECT 3 AS place" if not region else "SELECT id AS place FROM place WHERE parent = 1000 UNION ALL SELECT 1000"
    more = {
        "wh": where,
        "loc": """MATERIALIZED (SELECT id AS i FROM person WHERE place IN (SELECT place FROM wh)
               UNION SELECT i FROM (SELECT * FROM works_at UNION ALL SELECT * FROM studies_at) WHERE j IN (SELECT id FROM organisation WHERE place IN (SELECT place FROM wh)))""",
        "b(src, i, level) USING KEY (src, i)": f"(SELECT i, i, 0 FROM loc UNION SELECT b.src, k.j, min(b.level) + 1 FROM b JOIN knows k ON k.i = b.i WHERE b.level < {h} AND NOT EXISTS (SELECT 1 FROM recurring.b r WHERE r.src = b.src AND r.i = k.j) GROUP BY b.src, k.j)",
        "pr": "MATERIALIZED (SELECT src AS p1, i AS p2 FROM b WHERE src < i AND i IN (SELECT i FROM loc))",
        "cm": "SELECT p1, p2, count(*) AS n FROM pr JOIN interest_lines a ON a.i = p1 JOIN interest_lines c ON c.i = p2 AND c.tag = a.tag GROUP BY p1, p2",
    }
    limit = "" if k is None else f" LIMIT {k}"
    return sql(f"SELECT pr.p1, pr.p2, CAST(coalesce(cm.n, 0) AS BIGINT) AS common FROM pr LEFT JOIN cm ON cm.p1 = pr.p1 AND cm.p2 = pr.p2 ORDER BY common DESC, p1, p2{limit}", "knows", "person", "place", "works_at", "studies_at", "organisation", "interest_lines", more=more, recursive=True)


def _similar(spark, d, h, k=20, **how):
    return workloads.nearby_similar_pairs(Purchases(spark, d).load("knows"), k, h, how.pop("place", 3), **how)


def _register_pairs() -> None:
    for h in range(1, 6):
        query(_pairs_sql(h), f"pairs_h{h}")(lambda spark, d, h=h: _similar(spark, d, h))


_register_pairs()


@query(_pairs_sql(2, region=True))
def pairs_region(spark, d):
    return _similar(spark, d, 2, place=1000, include_descendants=True)


@query(_pairs_sql(3, k=None))
def pairs_unpruned(spark, d):
    return _similar(spark, d, 3, k=None, prune=False)


@query(_pairs_sql(3, k=None))
def pairs_full_radius(spark, d):
    return baselines.pairs_full_radius(Purchases(spark, d).load("knows"), None, 3, 3)


@query(_pairs_sql(3, k=None))
def pairs_bidirectional(spark, d):
    return baselines.pairs_bidirectional(Purchases(spark, d).load("knows"), None, 3, 3)


LOCAL = """SELECT id AS i FROM person WHERE place IN ({0}) UNION
SELECT i FROM (SELECT * FROM works_at UNION ALL SELECT * FROM studies_at) WHERE j IN (SELECT id FROM organisation WHERE place IN ({0}))"""


@query(sql(LOCAL.format("3"), "person", "works_at", "studies_at", "organisation"))
def people_of_place(spark, d):
    return workloads.people_of_place(Purchases(spark, d), 3)


@query(sql(LOCAL.format("SELECT id FROM place WHERE parent = 1000"), "person", "works_at", "studies_at", "organisation", "place"))
def people_of_region(spark, d):
    return workloads.people_of_place(Purchases(spark, d), 1000, include_descendants=True)


# Central people of a topic --------------------------------------------------------------------------


def _central_sql(tag: str, k: int | None) -> str:
    more = {
        "mem": f"MATERIALIZED (SELECT DISTINCT j AS i FROM member WHERE i IN (SELECT p_partkey FROM part WHERE p_brand = '{tag}' OR p_brand || '/' || p_type = '{tag}'))",
        "e": "MATERIALIZED (SELECT k.i, k.j FROM knows k JOIN mem a ON a.i = k.i JOIN mem c ON c.i = k.j)",
        "b(src, i, level) USING KEY (src, i)": "(SELECT i, i, 0 FROM mem UNION SELECT b.src, k.j, min(b.level) + 1 FROM b JOIN e k ON k.i = b.i WHERE NOT EXISTS (SELECT 1 FROM recurring.b r WHERE r.src = b.src AND r.i = k.j) GROUP BY b.src, k.j)",
        "s": "SELECT i, CAST(count(*) AS BIGINT) AS reach, CAST(sum(level) AS BIGINT) AS dist_sum FROM b GROUP BY i",
        "n": "SELECT count(*) AS n FROM mem",
    }
    limit = "" if k is None else f" LIMIT {k}"
    return sql(
        f"SELECT i AS person_id, reach, dist_sum, round(CASE WHEN (n.n - 1) * dist_sum = 0 THEN 0 ELSE CAST(reach - 1 AS DOUBLE) * (reach - 1) / ((n.n - 1) * dist_sum) END, 9) AS ccv FROM s, n ORDER BY ccv DESC, person_id{limit}",
        "knows",
        "member",
        more=more,
        recursive=True,
    )


def _central(spark, d, k, tag, method="bitwise"):
    return workloads.topic_central_people(Purchases(spark, d), k, tag, method)


@query(_central_sql(BRAND, 10))
def central_brand(spark, d):
    return _central(spark, d, 10, BRAND)


@query(_central_sql("Brand#13/LARGE", None))
def central_fine_tag(spark, d):
    return _central(spark, d, None, "Brand#13/LARGE")


@query(_central_sql(BRAND, None))
def closeness_boolean(spark, d):
    return _central(spark, d, None, BRAND, "boolean")


@query(_central_sql(BRAND, None))
def kernel_block_csr(spark, d):
    w = Purchases(spark, d)
    members = materialize(workloads.topic_members(w, BRAND), "members")
    edges = materialize(workloads.induced(w.knows, members), "induced")
    sums = baselines.closeness_kernel(edges, members)
    n = members.count()
    return sums.select(F.col("i").alias("person_id"), "reach", "dist_sum", F.round(centrality.score(F.col("reach"), F.col("dist_sum"), n), 9).alias("ccv"))


# Navigation -----------------------------------------------------------------------------------------


@query(sql("SELECT DISTINCT m.i AS forum, p.place FROM member m JOIN person p ON p.id = m.j", "member", "person"))
def forum_places(spark, d):
    return workloads.forum_member_places(Purchases(spark, d))


@query(sql("SELECT m.i AS forum, p.place, CAST(count(*) AS BIGINT) AS n FROM member m JOIN person p ON p.id = m.j GROUP BY ALL", "member", "person"))
def forum_place_counts(spark, d):
    return workloads.forum_member_places(Purchases(spark, d), count=True)


@query(sql("SELECT DISTINCT j AS person FROM member WHERE i IN (1, 2, 3, 50)", "member"))
def members_of_forums(spark, d):
    return workloads.members_of(Purchases(spark, d), [1, 2, 3, 50])


def _loop(spark, d):
    return _communities(spark, d, None, datetime.date(1998, 6, 1), 2, "loop")


query(_communities_sql("1998-06-01", 2, None), "communities_loop")(_loop)
