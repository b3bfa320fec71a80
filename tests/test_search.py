"""Searches, components, centrality and relabelling against plain Python on small and random graphs."""

import random
from collections import deque
from decimal import Decimal

import pytest

from spgraph import baselines, components, relabel
from spgraph.functions import semiring as sr
from spgraph.operators import bitset, centrality, traverse

SHAPES = {
    "edge": [(0, 1)],
    "path": [(k, k + 1) for k in range(6)],
    "odd cycle": [(k, (k + 1) % 5) for k in range(5)],
    "even cycle": [(k, (k + 1) % 6) for k in range(6)],
    "two parts": [(0, 1), (1, 2), (10, 11)],
    "complete": [(i, j) for i in range(6) for j in range(i)],
    "star": [(0, k) for k in range(1, 9)],
}


def frame(spark, edges, both=True):
    rows = sorted({(a, b) for a, b in edges} | ({(b, a) for a, b in edges} if both else set()))
    return spark.createDataFrame(rows, "i long, j long")


def distances(edges, source, both=True):
    near = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        if both:
            near.setdefault(b, set()).add(a)
    found, queue = {source: 0}, deque([source])
    while queue:
        v = queue.popleft()
        for w in near.get(v, ()):
            if w not in found:
                found[w] = found[v] + 1
                queue.append(w)
    return found


def test_two_sided_distances_on_all_pairs(spark):
    """All shapes in one graph, each with its own number range, and a directed one."""
    edges, pairs = [], []
    for k, shape in enumerate(SHAPES.values()):
        edges += [(100 * k + a, 100 * k + b) for a, b in shape]
    rnd = random.Random(1)
    edges += [(1000 + rnd.randrange(25), 1000 + rnd.randrange(25)) for _ in range(30)]
    edges = [(a, b) for a, b in edges if a != b]
    vertices = sorted({v for e in edges for v in e}) + [5000]
    want = {}
    for a in vertices:
        d = distances(edges, a)
        for b in vertices:
            if a // 100 == b // 100 or rnd.random() < 0.02:
                pairs.append((len(pairs), a, b))
                want[len(pairs) - 1] = d.get(b, -1)
    got = {r.pair: r.hops for r in traverse.bidirectional_pairs(frame(spark, edges), spark.createDataFrame(pairs, "pair int, v1 long, v2 long")).collect()}
    assert got == want


def test_two_sided_directed_and_bounded(spark):
    edges = [(0, 1), (1, 2), (2, 0), (2, 3), (3, 4)]
    g = frame(spark, edges, both=False)
    assert traverse.bidirectional(g, 0, 4, directed=True) == 4
    assert traverse.bidirectional(g, 4, 0, directed=True) == -1
    trace = []
    assert traverse.bidirectional(g, 0, 4, directed=True, trace=trace) == 4 and [t["level"] for t in trace] == [1, 2]
    assert traverse.bidirectional(g, 0, 4, directed=True, trace=trace) == 4 and len(trace) == 4
    assert traverse.bidirectional(frame(spark, edges), 0, 4, max_level=2) == -1
    assert traverse.bidirectional(frame(spark, edges), 0, 4, max_level=3) == 3


def test_searches_agree(spark):
    rnd = random.Random(2)
    edges = [e for e in {(rnd.randrange(40), rnd.randrange(40)) for _ in range(45)} if e[0] != e[1]]
    g = frame(spark, edges)
    vertices = sorted({v for e in edges for v in e})
    want = {(s, v): n for s in vertices for v, n in distances(edges, s).items()}
    got = {(r.src, r.i): r.level for r in traverse.msbfs(g, spark.createDataFrame([(v,) for v in vertices], "i long")).collect()}
    assert got == want
    source = vertices[0]
    one = spark.createDataFrame([(source,)], "i long")
    alone = distances(edges, source)
    for how in ("push", "pull", "auto"):
        assert {r.i: r.level for r in traverse.bfs(g, one, direction=how).collect()} == alone
    assert {r.i: r.level for r in traverse.bfs(g, one, sr=sr.lor_first).collect()} == alone
    assert {r.i: r.level for r in traverse.bfs(g, one, max_level=2).collect()} == {v: n for v, n in alone.items() if n <= 2}
    sums = {v: (sum((s, v) in want for s in vertices), sum(n for (s, w), n in want.items() if w == v)) for v in vertices}
    every = spark.createDataFrame([(v,) for v in vertices], "i long")
    assert {r.i: (r.reach, r.dist_sum) for r in bitset.msbfs(g, every)[0].collect()} == sums
    assert {r.i: (r.reach, r.dist_sum) for r in baselines.closeness_kernel(g, every, block=9).collect()} == sums


@pytest.mark.parametrize("n", [62, 63, 64, 65, 128])
def test_bits_at_word_ends(spark, n):
    """A star: all leaves reach each other in two hops; the last source of a word is the sign bit."""
    g = frame(spark, [(0, k) for k in range(1, n + 1)])
    every = spark.range(n + 1).withColumnRenamed("id", "i")
    got = {r.i: (r.reach, r.dist_sum, r.ccv) for r in centrality.closeness(g, every).collect()}
    assert got[0] == (n + 1, n, 1.0)
    assert all(got[k] == (n + 1, 2 * n - 1, n / (2 * n - 1)) for k in range(1, n + 1))
    numbered = every.selectExpr("i", "i as k")
    assert {(r.i, r.k) for r in bitset.unpack(bitset.pack(numbered)).collect()} == {(k, k) for k in range(n + 1)}


def test_closeness_of_degenerate_graphs(spark):
    none = spark.createDataFrame([], "i long, j long")
    some = spark.range(3).withColumnRenamed("id", "i")
    for method in ("bitwise", "boolean"):
        assert {tuple(r) for r in centrality.closeness(none, some, method).collect()} == {(k, 1, 0, 0.0) for k in range(3)}
    assert centrality.closeness(none, some.limit(0)).count() == 0


def test_direction_of_reach(spark):
    g = frame(spark, [(0, 1), (1, 2), (2, 0), (2, 3)], both=False)
    every = spark.range(4).withColumnRenamed("id", "i")
    into = {r.i: r.reach for r in centrality.closeness(g, every).collect()}
    out = {r.i: r.reach for r in centrality.closeness(g, every, direction="out").collect()}
    assert into == {0: 3, 1: 3, 2: 3, 3: 4} and out == {0: 4, 1: 4, 2: 4, 3: 1}


def union_find(vertices, edges):
    root = {v: v for v in vertices}

    def find(v):
        while root[v] != v:
            v = root[v]
        return v

    for a, b in edges:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {v: find(v) for v in vertices}


def test_components(spark):
    rnd = random.Random(3)
    vertices = list(range(120))
    edges = [(rnd.randrange(120), rnd.randrange(120)) for _ in range(70)] + [(k, k + 1) for k in range(90, 118)]
    g = spark.createDataFrame([*edges, (None, 3), (4, 4)], "i long, j long")
    every = spark.range(120).withColumnRenamed("id", "v")
    want = union_find(vertices, edges)
    trace_a, trace_b = [], []
    assert {r.v: r.comp for r in components.hook_shortcut(g, every, trace=trace_a).collect()} == want
    assert {r.v: r.comp for r in components.label_spread(g, every, trace=trace_b).collect()} == want
    small = {r.v: r.comp for r in components.contract(g).collect()}
    assert small == {v: c for v, c in want.items() if v != c}
    assert components.contract(g.limit(0)).count() == 0
    chain = spark.range(300).selectExpr("id as i", "id + 1 as j")
    assert {r.comp for r in components.contract(chain).collect()} == {0} and components.contract(chain).count() == 300
    assert len(trace_a) < len(trace_b)  # shortcuts against one hop a round
    assert components.hook_shortcut(g.limit(0)).count() == 0


def test_components_by_group(spark):
    rnd = random.Random(4)
    edges = [(t, rnd.randrange(30), rnd.randrange(30)) for t in "abc" for _ in range(20)]
    got = components.hook_shortcut(spark.createDataFrame(edges, "tag string, i long, j long"), spark.createDataFrame([(t, v) for t in "abcd" for v in range(30)], "tag string, v long"), ["tag"])
    want = {(t, v): c for t in "abcd" for v, c in union_find(range(30), [(a, b) for u, a, b in edges if u == t]).items()}
    assert {(r.tag, r.v): r.comp for r in got.collect()} == want


def test_relabelling(spark):
    rnd = random.Random(5)
    ids = {Decimal(rnd.randrange(1 << 64)) for _ in range(300)} | {Decimal((1 << 64) - 1), Decimal(0)}
    df = spark.createDataFrame([(x,) for x in ids] * 2 + [(None,)], "id decimal(20,0)")
    made = {r.sparse_id: r.dense_id for r in relabel.dense_ids(df, "id").collect()}
    assert [x for x, _ in sorted(made.items(), key=lambda p: p[1])] == sorted(ids) and sorted(made.values()) == list(range(len(ids)))
    hashed = {r.sparse_id: r.dense_id for r in relabel.dense_ids(df, "id", order="hash").collect()}
    assert set(hashed) == ids and sorted(hashed.values()) == list(range(len(ids)))
    last = {r.sparse_id: r.dense_id for r in relabel.dense_ids(df, "id", nulls=True).collect()}
    assert last[None] == len(ids)
    assert relabel.dense_ids(df.limit(0), "id").count() == 0
