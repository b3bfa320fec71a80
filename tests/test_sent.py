"""What the graph queries send and hold: lines are dealt out once, other forums' lines meet no order, levels pack, hubs stay right."""

import datetime
import random

import numpy as np
import pytest

from spgraph import metrics, workloads
from spgraph.operators import blocks
from spgraph.queries import load
from spgraph.sources import worlds
from spgraph.sources.worlds import Purchases

QUERIES, _ = load()


def plan(df) -> list[str]:
    return df._jdf.queryExecution().executedPlan().toString().splitlines()


def at(lines: list[str], *words: str) -> list[int]:
    return [k for k, line in enumerate(lines) if all(w in line for w in words)]


@pytest.fixture
def shuffled(spark):
    """No table is small enough for a broadcast."""
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_lines_are_dealt_out_once_for_acquaintances(spark, tiny):
    lines = plan(Purchases(spark, tiny).knows)
    assert len(at(lines, "FileScan", "l_partkey")) == 1
    assert len(at(lines, "Exchange")) == 4  # lines and orders by order, their join by part and week, pairs


def test_acquaintances_of_odd_rows(spark, monkeypatch):
    """Repeated lines and orders, orders of several people, missing keys, days before the first week."""
    rnd = random.Random(3)
    day = datetime.datetime(1994, 12, 20)
    lines = [(rnd.choice([None, *range(40)]), rnd.choice([None, 1, 2, 3]), 1, k, 30.0, 1.0, rnd.choice([None, day + datetime.timedelta(days=rnd.randrange(60), hours=5)])) for k in range(300)]
    orders = [(rnd.choice([None, *range(40)]), rnd.choice([None, *range(25)])) for _ in range(60)]
    tables = {
        "lineitem": spark.createDataFrame(lines * 2, "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_shipdate timestamp_ntz"),
        "orders": spark.createDataFrame(orders, "o_orderkey long, o_custkey long"),
    }
    monkeypatch.setattr(worlds, "read", lambda s, d, name: tables[name])
    cells = {}
    for order, part, _, _, _, _, shipped in lines:
        for key, person in orders:
            if None not in (order, part, shipped, person) and key == order:
                cells.setdefault((part, (shipped.date() - datetime.date(1995, 1, 1)).days // 7), set()).add(person)
    want = {(a, b) for people in cells.values() for a in people for b in people if a != b}
    got = [tuple(r) for r in Purchases(spark, "").knows.collect()]
    assert len(got) == len(want) > 100 and set(got) == want


def test_lines_of_other_forums_meet_no_order(spark, tiny, shuffled):
    world = Purchases(spark, tiny)
    found = workloads.topic_members(world, "Brand#13")
    lines = plan(found)
    assert at(lines, "Join", "l_orderkey")[0] < at(lines, "LeftSemi")[0]
    want = sorted(r.i for r in found.collect())
    world.load("member")
    assert want and want == sorted(r.i for r in workloads.topic_members(world, "Brand#13").collect())
    assert not at(plan(workloads.topic_members(world, "Brand#13")), "lineitem")


def test_kernel_finds_members_once(spark, tiny):
    assert not at(plan(QUERIES["kernel_block_csr"](spark, tiny)), "lineitem")


def test_levels_of_a_vertex_follow_each_other():
    ring = np.arange(50)
    rows = [r for b in blocks.boolean_levels(ring, (ring + 1) % 50, ring) for r in b.column("i").to_pylist()]
    assert len(rows) == 2500 and sum(a != b for a, b in zip(rows, rows[1:], strict=False)) == 49


@pytest.mark.parametrize("slots", [0, 1, 3, 64])
def test_hubs_beyond_the_slots(monkeypatch, slots):
    """A hub's edges are reduced apart; frontiers of few and of many edges give the levels of a plain search."""
    monkeypatch.setattr(blocks, "SLOTS", slots)
    rnd = random.Random(slots)
    edges = sorted({(rnd.randrange(90), rnd.randrange(90)) for _ in range(140)} | {(0, k) for k in range(80)} | {(k, 7) for k in range(80)})
    i, j = np.array([e for e in edges if e[0] != e[1]]).T
    ids = np.unique(np.r_[i, j])
    want = {}
    for s in ids.tolist():
        want[s, s], front, level = 0, {s}, 0
        while front:
            level += 1
            front = {b for a, b in zip(i.tolist(), j.tolist(), strict=True) if a in front and (s, b) not in want}
            want |= {(s, b): level for b in front}
    got = {(r["src"], r["i"]): r["level"] for b in blocks.boolean_levels(i, j, ids) for r in b.to_pylist()}
    assert got == want
    for made in (blocks.bit_sums(i, j, ids, None), blocks.boolean_sums(i, j, ids)):
        assert {r["i"]: r["dist_sum"] for r in made.to_pylist()} == {v: sum(n for (_, w), n in want.items() if w == v) for v in ids.tolist()}


def test_counters_share_the_components(spark, tiny, monkeypatch):
    """Components of one graph were found for each of its searches; words are packed by ids, so their number can be repeated."""
    calls, once = [], blocks.parted
    monkeypatch.setattr(blocks, "parted", lambda edges: calls.append(1) or once(edges))
    got = sorted(map(tuple, metrics.search_counters(spark, tiny).collect()))
    assert len(calls) == 1
    assert got == sorted(map(tuple, metrics.search_counters(spark, tiny).collect()))


def test_words_do_not_depend_on_the_order_of_sources():
    edges = np.random.default_rng(2).integers(0, 300, (2, 400))
    ids = np.unique(edges)
    assert blocks.bit_sums(*edges, ids, None).equals(blocks.bit_sums(*edges, np.random.default_rng(3).permutation(ids), None))


def test_sweep_runs_all_parameter_sets_of_the_experiment(spark, monkeypatch):
    """Two sets of each workload were run."""
    ran = []
    monkeypatch.setattr(metrics, "load", lambda *_: (None, None))
    monkeypatch.setattr(metrics.params, "uniform", lambda purchases, messages, query, n, seed: [{"x": k} for k in range(n)])
    monkeypatch.setattr(metrics, "run", lambda purchases, messages, query, p: ran.append((query, p["x"])) or spark.range(1))
    rows = QUERIES["bench_param_sweep"](spark, "").collect()
    assert len(rows) == 320 and ran == [(q, k) for q in ("path", "communities", "pairs", "central") for k in range(80)]
