"""The four workloads on hand-made worlds, and registered queries against their SQL."""

import datetime
import os
import random
import re

import duckdb
import pytest
from pyspark.sql import functions as F

from spgraph import baselines, components, metrics, params, workloads
from spgraph.queries import load
from spgraph.sources.tables import TABLES
from spgraph.sources.worlds import Messages, Purchases
from spgraph.streaming import replies as st
from tests.test_search import distances

QUERIES, SQL = load()


class Made(Purchases):
    """A world from Python lists."""

    def __init__(self, spark, edges, people, interest=(), homes=None):
        super().__init__(spark, "")
        self.knows = spark.createDataFrame(sorted({(a, b) for a, b in edges} | {(b, a) for a, b in edges}), "i long, j long")
        self.person = spark.createDataFrame([(p, datetime.date(1990 + p % 5, 1, 1), (homes or {}).get(p, 0)) for p in people], "id long, birthday date, place long")
        self.interest_lines = spark.createDataFrame([(p, t, 1) for p, t in interest], "i long, tag string, n long")
        self.tag = spark.createDataFrame([(t,) for t in sorted({t for _, t in interest} | {"nobody"})], "name string")
        self.organisation = spark.createDataFrame([], "id long, place long")
        self.works_at = self.studies_at = spark.createDataFrame([], "i long, j long")


@pytest.fixture(scope="module")
def world(spark):
    rnd = random.Random(7)
    people = range(40)
    edges = [e for e in {(rnd.randrange(40), rnd.randrange(40)) for _ in range(46)} if e[0] != e[1]]
    interest = sorted({(rnd.randrange(40), rnd.choice("xyz")) for _ in range(60)})
    made = Made(spark, edges, people, interest, {p: int(p >= 22) for p in people})
    made.plain = edges, interest
    return made


@pytest.mark.parametrize("h", range(7))
def test_meeting_in_the_middle(world, h):
    edges, interest = world.plain
    tags = {p: {t for q, t in interest if q == p} for p in range(40)}
    want = set()
    for a in range(22):
        d = distances(edges, a)
        want |= {(a, b, len(tags[a] & tags[b])) for b in range(a + 1, 22) if d.get(b, 99) <= h}
    for prune in (True, False):
        assert {tuple(r) for r in workloads.nearby_similar_pairs(world, None, h, 0, prune=prune).collect()} == want
    if h in (2, 3):
        assert {tuple(r) for r in baselines.pairs_full_radius(world, None, h, 0).collect()} == want
        assert {tuple(r) for r in baselines.pairs_bidirectional(world, None, h, 0).collect()} == want


def test_three_half_weights_do_not_meet(spark):
    made = Made(spark, [(9, 1), (9, 2), (9, 3)], [1, 2, 3, 9], homes={9: 1})
    locals_ = workloads.people_of_place(made, 0)
    assert workloads.meet_pairs(workloads.meetings(made, locals_, 1)).count() == 0
    assert workloads.nearby_similar_pairs(made, None, 2, 0).count() == 3
    assert workloads.nearby_similar_pairs(made, 0, 2, 0).count() == 0


def test_communities(world):
    edges, interest = world.plain
    born = datetime.date(1992, 1, 1)
    want = {"nobody": 0}
    for t in "xyz":
        own = {p for p, u in interest if u == t and 1990 + p % 5 >= 1992}
        inside = [(a, b) for a, b in edges if a in own and b in own]
        want[t] = max((len(set(distances(inside, p)) | {p}) for p in own), default=0)
    for strategy in ("grouped", "loop"):
        got = workloads.largest_interest_communities(world, None, born, strategy=strategy).collect()
        assert {r.tag_name: r.range for r in got} == want
        assert [tuple(r) for r in got] == sorted(want.items(), key=lambda r: (-r[1], r[0]))
    late = workloads.largest_interest_communities(world, 2, datetime.date(2020, 1, 1)).collect()
    assert [tuple(r) for r in late] == [("nobody", 0), ("x", 0)]


def test_threshold_counts_both_ways(spark):
    class Talk(Messages):
        def __init__(self):
            super().__init__(spark, "")
            writers = [1, 2, 1, 1, 1, 2, 2]  # comments 0..6
            self.creator = spark.createDataFrame(list(enumerate(writers)), "i long, j long")
            self.comment = self.creator.select(F.col("i").alias("id"), F.col("j").alias("person"))
            self.reply_of = spark.createDataFrame([(2, 1), (3, 1), (4, 1), (5, 0), (6, 6)], "i long, j long")
            self.knows = spark.createDataFrame([(1, 2), (2, 1), (2, 3), (3, 2)], "i long, j long")

    talk = Talk()
    assert {tuple(r) for r in workloads.reply_counts(talk).collect()} == {(1, 2, 3), (2, 1, 1)}
    hops = {x: workloads.frequent_contact_distance(talk, 1, 2, x, s).first().hops for x in (-1, 0, 1) for s in ("materialize",)}
    assert hops == {-1: 1, 0: 1, 1: -1}
    assert [workloads.frequent_contact_distance(talk, 1, 2, x, "lazy").first().hops for x in (0, 1)] == [1, -1]
    assert workloads.frequent_contact_distance(talk, 1, 3, -1).first().hops == 2
    assert workloads.frequent_contact_distance(talk, 1, 3, 0).first().hops == -1
    assert workloads.frequent_contact_distance(talk, 77, 77, 0).first().hops == 0


def test_larger_parameters_never_contradict_smaller_ones(spark, tiny):
    m = Messages(spark, tiny).load("knows", "creator", "reply_of")
    pairs = spark.createDataFrame([(k, a, b) for k, (a, b) in enumerate([(1, 2), (3, 4), (5, 11), (2, 9)])], "pair int, v1 long, v2 long")
    by_x = [{r.pair: r.hops for r in workloads.contact_distances(m, pairs, x).collect()} for x in (-1, 0)]
    assert all(by_x[1][p] == -1 or by_x[1][p] >= n >= 0 for p, n in by_x[0].items())
    p = Purchases(spark, tiny).load("knows", "interest_lines")
    near = [{(r.p1, r.p2) for r in workloads.nearby_similar_pairs(p, None, h, 3).collect()} for h in (1, 2)]
    assert near[0] <= near[1]
    ranges = [{r.tag_name: r.range for r in workloads.tag_ranges(p, datetime.date(y, 1, 1)).collect()} for y in (1994, 1996)]
    assert all(ranges[1][t] <= n for t, n in ranges[0].items())


def test_worlds_are_sound(spark, tiny):
    for w in (Purchases(spark, tiny), Messages(spark, tiny)):
        k = w.knows
        turned = k.select(F.col("j").alias("i"), F.col("i").alias("j"))
        assert k.exceptAll(turned).count() == 0 and k.where("i = j").count() == 0 and k.count() == k.distinct().count()


def test_parameters_are_repeatable(spark, tiny):
    p, m = Purchases(spark, tiny), Messages(spark, tiny)
    for q in ("path", "communities", "pairs", "central"):
        assert params.uniform(p, m, q, 5) == params.uniform(p, m, q, 5) and len(params.uniform(p, m, q, 5)) == 5
    assert metrics.break_even(10, 3) == 4 and metrics.orders_of_magnitude(100, 1) == 2 and metrics.source_lines("spgraph") > 1000


def test_late_rows_are_dropped(spark, tmp_path):
    """Files in order: the third holds a row older than the watermark that the first has set (it filters from the next batch but one)."""
    rows = [(1, "2024-01-02 12:00:00"), (2, "2024-01-02 18:00:00"), (3, "2024-01-03 12:00:00")], [(5, "2024-01-03 13:00:00")], [(4, "2024-01-01 01:00:00"), (6, "2024-01-05 00:00:00")], [(7, "2024-01-06 00:00:00")]
    for k, part in enumerate(rows):
        df = spark.createDataFrame([(i, t) for i, t in part], "event_id long, ts string").selectExpr("event_id", "cast(ts as timestamp) ts", "'a' event_type")
        df.coalesce(1).write.mode("append").parquet(str(tmp_path / f"in/{k}"))
        for f in (tmp_path / f"in/{k}").iterdir():
            os.utime(f, (1_700_000_000 + 100 * k,) * 2)  # files come in the order of their times
    stream = spark.readStream.schema("event_id long, ts timestamp, event_type string").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    got = st.drain(st.tumbling(stream.withWatermark("ts", "1 hour")))
    assert sum(r.n for r in got.collect()) == 4  # events 1, 2, 3 and 5 are in closed windows, 4 came late


FAST = [
    n
    for n in sorted(SQL)
    if n.startswith(("op_", "plan_", "agg_", "win_", "set_", "fn_", "join_", "src_", "sink_", "filter_", "proj_", "sql_", "sort_", "udf", "udaf", "udtf", "relabel_", "stream_"))
    or n in ("central_brand", "communities_top10", "path_threshold_0", "path_lazy", "pairs_h3", "components_hook", "components_conversations", "graph_stats", "reply_counts", "knows_edges", "person_vertices", "forum_places", "forum_place_counts", "people_of_region", "same_text_edges", "near_vectors", "chain_depths", "bfs_auto", "msbfs_bounded")
]


@pytest.fixture(scope="module")
def duck(tiny):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", FAST)
def test_query_equals_its_sql(spark, tiny, duck, name):
    found = duck.execute(SQL[name])
    names = [c[0] for c in found.description]
    want = sorted(str(tuple(map(str, r))) for r in found.fetchall())
    df = QUERIES[name](spark, tiny)
    assert sorted(names) == sorted(df.columns)
    assert sorted(str(tuple(str(r[c]) for c in names)) for r in df.collect()) == want


def test_bucketed_edges_need_no_exchange(spark, tiny):
    QUERIES["sink_bucketed_edges"](spark, tiny).count()
    plan = spark.table("spgraph_member_by_person").groupBy("i").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_entry_without_the_text_operators(spark, tiny, monkeypatch):
    import __spark_entry__ as entry

    real = entry.importlib.util.find_spec
    monkeypatch.setattr(entry.importlib.util, "find_spec", lambda n, *a: None if n in ("spgraph.llm.queries", "corpus_pipeline") else real(n, *a))
    assert not [q for q in entry.queries() if q.startswith("op1_") or q == "pipeline"] and set(entry.oracle_sql()) <= set(entry.queries())
    assert components.hook_shortcut(spark.createDataFrame([(1, 2)], "i long, j long")).count() == 2


def test_previous_row_across_days_and_without_a_time(spark):
    from datetime import datetime, timedelta

    from spgraph.operators.relational import previous

    start = datetime(2024, 1, 1, 22)
    rows = [(k, start + timedelta(hours=5 * (k // 2)), k % 3 or None, "x") for k in range(40)] + [(90, None, 1, "y"), (91, None, 1, "y")]
    frame = spark.createDataFrame(rows, "id long, ts timestamp, key int, _n string")
    want, last = {}, {}
    for i, ts, key, _ in sorted(rows, key=lambda r: (r[1] is not None, r[1] or start, r[0])):
        want[i], last[key] = last.get(key), i
    got = previous(frame.withColumnRenamed("_n", "extra"), ["key"], "ts", "id", "before")
    assert got.columns == ["id", "ts", "key", "extra", "before"]
    assert {r.id: r.before for r in got.collect()} == want
    assert previous(frame.limit(0), ["key"], "ts", "id", "before").count() == 0


def test_merged_replies_take_a_repeated_batch_once(spark, tmp_path):
    from spgraph.streaming.replies import merged_replies, reply_merge

    put = reply_merge(f"file://{tmp_path}/counts")
    first = spark.createDataFrame([(2, 1, 7, 8), (3, 2, 8, 7), (4, 3, 7, 8), (5, None, 9, None), (6, 5, 9, 9)], "event_id long, previous long, i long, j long")
    put(first, 0)
    put(first, 0)
    put(first.limit(1), 1)
    assert {tuple(r) for r in merged_replies(spark, f"file://{tmp_path}/counts").collect()} == {(7, 8, 3), (8, 7, 1)}


def test_interval_pairs_meet_by_thread_and_time(spark, tmp_path):
    """Pairs over the ends of spans are found, each once; the join's keys hold time as well as the thread."""
    from spgraph.streaming import replies

    rnd = random.Random(3)
    times = [0, 1, 599, 600, 601, 3599, 3600, 3601, 4199, 4200, 7199, 7200, -1, -600, -3600, *(rnd.randrange(-9000, 20000) for _ in range(120))]
    rows = [(k, (x + 1_704_067_200) * 1_000_000 + rnd.choice([0, 0, 1, 999_999]), rnd.randrange(4), rnd.randrange(2)) for k, x in enumerate(times)]
    frame = spark.createDataFrame(rows, "event_id long, us long, user_id long, thread int").selectExpr("event_id", "timestamp_micros(us) AS ts", "user_id", "thread")
    frame.write.parquet(f"{tmp_path}/events")
    stream = spark.readStream.schema(frame.schema).parquet(f"{tmp_path}/events")
    joined = replies.interval_pairs(stream.withWatermark("ts", "3650 days"))
    assert re.search(r"s1#\d+L = s2#\d+L", joined._jdf.queryExecution().analyzed().toString())
    got = sorted((r.e1, r.e2) for r in replies.drain(joined).collect())
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[3] == b[3] and a[2] != b[2] and a[1] < b[1] <= a[1] + 600_000_000)
    assert got == want and len(got) > 100
