"""Searches by blocks of the matrix against plain searches: many components, shares of sources, blocks too large for a task."""

import random
from collections import Counter

import numpy as np
import pytest

from spgraph import baselines, metrics
from spgraph.operators import bitset, blocks, centrality, traverse

from .test_search import distances, frame


def graph(seed=5, parts=6, size=30, ids=40):
    """Components of about ``size`` vertices, pairs and vertices alone, with ids far apart."""
    rnd = random.Random(seed)
    edges = {(p * 10**6 + rnd.randrange(size), p * 10**6 + rnd.randrange(size)) for p in range(parts) for _ in range(size)}
    edges |= {(10**9 + 2 * k, 10**9 + 2 * k + 1) for k in range(ids)}
    edges = sorted(e for e in edges if e[0] != e[1])
    return edges, sorted({v for e in edges for v in e} | {-3, -9})


def expected(edges, sources, both=True):
    return {(s, v): n for s in sources for v, n in distances(edges, s, both).items()}


def sums_of(want, vertices):
    reach, dist = Counter(), Counter()
    for (_, v), n in want.items():
        reach[v] += 1
        dist[v] += n
    return {v: (reach[v], dist[v]) for v in vertices}


@pytest.fixture(params=["whole", "shares", "rounds"])
def way(request, monkeypatch):
    if request.param == "shares":
        monkeypatch.setattr(blocks, "SMALL", 8)
        monkeypatch.setattr(blocks, "WORK", 16)
    if request.param == "rounds":
        monkeypatch.setattr(blocks, "EDGES", 20)
    return request.param


def test_bit_packed_and_boolean_searches(spark, way):
    edges, vertices = graph()
    sources = vertices[::2]
    want = expected(edges, sources)
    g, every = frame(spark, edges), spark.createDataFrame([(v,) for v in vertices], "i long")
    some = spark.createDataFrame([(v,) for v in sources], "i long")
    reach, levels = bitset.msbfs(g, every, some)
    assert {r.i: (r.reach, r.dist_sum) for r in reach.collect()} == sums_of(want, vertices)
    assert {(r.i, r.level): r.n for r in levels.collect()} == Counter((v, n) for (_, v), n in want.items() if n)
    got = traverse.msbfs(g, some).collect()
    assert len(got) == len(want) and {(r.src, r.i): r.level for r in got} == want
    trace = []
    added = {r.i: (r.reach, r.dist_sum) for r in traverse.msbfs_sums(g, some, trace).collect()}
    assert added == {v: x for v, x in sums_of(want, vertices).items() if x[0]}
    levels = Counter(want.values())
    assert [(t["level"], t["frontier"]) for t in trace] == [(n, levels[n]) for n in range(1, max(levels) + 2)]


def test_components_need_no_rounds(spark, monkeypatch):
    """Sources of one word lie in one component and no level is a job: rounds made a row for each vertex and word of all sources."""
    edges, vertices = graph(parts=3, ids=5)
    g, every = frame(spark, edges), spark.createDataFrame([(v,) for v in vertices], "i long")
    want = sums_of(expected(edges, vertices), vertices)

    def rounds(*_, **__):
        raise AssertionError("a component that fits a task was searched by rounds")

    monkeypatch.setattr(bitset, "search", rounds)
    for method in ("bitwise", "boolean"):
        assert {r.i: (r.reach, r.dist_sum) for r in centrality.closeness(g, every, method).collect()} == want
    assert {r.i: (r.reach, r.dist_sum) for r in bitset.msbfs(g, every, block_words=1)[0].collect()} == want


def test_kernel_takes_blocks_of_any_size(spark, way):
    """Directed: what a vertex reaches; graphs of more edges than a task holds were refused."""
    edges, vertices = graph(seed=7, parts=3, ids=5)
    want = {v: (len(d), sum(d.values())) for v in vertices for d in [distances(edges, v, False)]}
    g, every = frame(spark, edges, both=False), spark.createDataFrame([(v,) for v in vertices], "i long")
    assert {r.i: (r.reach, r.dist_sum) for r in baselines.closeness_kernel(g, every).collect()} == want


@pytest.mark.parametrize("cells", [1, 100, 1 << 21])
def test_blocks_in_memory(monkeypatch, cells):
    monkeypatch.setattr(blocks, "CELLS", cells)
    edges, vertices = graph(seed=9, size=100)
    i, j = np.array(edges).T
    want = expected(edges, vertices, False)
    for made in (blocks.bit_sums(i, j, np.array(vertices), None), blocks.bit_sums(i, j, np.array(vertices), 1), blocks.boolean_sums(i, j, np.array(vertices))):
        rows = made.to_pylist()
        assert {r["i"]: (r["reach"], r["dist_sum"]) for r in rows} == sums_of(want, vertices)
        assert all(r["dist_sum"] == sum(k * n for k, n in enumerate(r["counts"], 1)) for r in rows)
    got = [tuple(r.values()) for b in blocks.boolean_levels(i, j, np.array(vertices)) for r in b.to_pylist()]
    assert len(got) == len(want) and {(s, v): n for s, v, n in got} == want


def test_counters_need_no_rounds(spark, tiny, monkeypatch):
    """The counters of searches from many sources come from the blocks."""

    def rounds(*_, **__):
        raise AssertionError("searched by rounds")

    monkeypatch.setattr(bitset, "search", rounds)
    got = {r.method: (r.rounds, r.work) for r in metrics.search_counters(spark, tiny).collect()}
    assert set(got) == {"boolean", "bitwise", "one_sided", "two_sided"} and got["boolean"][0] == got["bitwise"][0] and got["boolean"][1] >= got["bitwise"][1] > 0
