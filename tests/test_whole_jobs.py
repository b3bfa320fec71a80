"""Queries that do their whole job, against brute force: no part of it is left out by ids or sizes."""

import pytest

from spgraph.queries import load, relational

QUERIES, _ = load()


class Forums:
    """Forums whose ids lie on both sides of any short prefix."""

    MEMBER = [(f, (f * m) % 11) for f in (1, 19, 20, 40, 41, 77, 5000) for m in (1, 2, 3)]
    KNOWS = [(a, b) for a in range(13) for b in range(13) if (a + b) % 3 == 1 and a != b]

    def __init__(self, spark, d):
        self.member = spark.createDataFrame(sorted(set(self.MEMBER)), "i long, j long")
        self.knows = spark.createDataFrame(self.KNOWS, "i long, j long")


@pytest.fixture
def forums(monkeypatch):
    monkeypatch.setattr(relational, "Purchases", Forums)


def test_theta_pairs_of_all_forums(spark, forums):
    member, want = set(Forums.MEMBER), {}
    for f, a in member:
        for g, b in member:
            if f == g and a < b:
                want[a, b] = want.get((a, b), 0) + 1
    assert {(r.p1, r.p2): r.n for r in QUERIES["join_theta_pairs"](spark, "").collect()} == want


def test_cosines_of_all_vectors_above_the_threshold(spark, monkeypatch):
    rows = [(k, k % 2, [float(k % 5 - 2), float(k % 7 - 3), 1.0]) for k in range(15, 45)]
    monkeypatch.setattr(relational, "T", lambda *_: spark.createDataFrame(rows, "vec_id long, label int, embedding array<float>"))
    norm = lambda x: sum(v * v for v in x) ** 0.5
    cosines = {(a, b): sum(u * v for u, v in zip(x, y, strict=True)) / norm(x) / norm(y) for a, la, x in rows for b, lb, y in rows if la == lb and a != b}
    got = {(r.i, r.j): r.cos for r in QUERIES["fn_cosine_vectors"](spark, "").collect()}
    assert got == pytest.approx({k: v for k, v in cosines.items() if v >= 0.3}, abs=1e-6)


def test_masks_of_all_members(spark, forums):
    inside = {j for _, j in Forums.MEMBER}
    semi, anti = ([tuple(r) for r in QUERIES[q](spark, "").select("i", "j").collect()] for q in ("join_semi_mask", "join_anti_mask"))
    assert sorted(semi) == sorted(e for e in Forums.KNOWS if e[0] in inside)
    assert sorted(anti) == sorted(e for e in Forums.KNOWS if e[0] in inside and e[1] not in inside)
    assert semi and anti


def test_both_ends_of_many_local_people(spark, monkeypatch):
    """More than 5,000 local people were refused; on a path, pairs within three hops are next to each other."""
    from types import SimpleNamespace

    from spgraph import baselines, workloads

    n = 5200
    monkeypatch.setattr(workloads, "people_of_place", lambda *_: spark.range(n).withColumnRenamed("id", "i"))
    monkeypatch.setattr(workloads, "common_interests", lambda _, pairs: pairs.selectExpr("p1", "p2", "0L AS common"))
    knows = spark.range(n - 1).selectExpr("explode(array(struct(id AS i, id + 1 AS j), struct(id + 1 AS i, id AS j))) AS e").select("e.*")
    got = {(r.p1, r.p2) for r in baselines.pairs_bidirectional(SimpleNamespace(knows=knows), None, 3, 0).collect()}
    assert got == {(k, k + d) for k in range(n) for d in (1, 2, 3) if k + d < n}
