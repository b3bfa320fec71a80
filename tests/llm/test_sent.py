"""What near-duplicate removal sends between tasks: neither texts nor shingles that one set has alone."""

import random
from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from spgraph.llm import simhash


def sent(spark):
    return spark.sparkContext._jsc.sc().statusStore().executorSummary("driver").totalShuffleWrite()


@pytest.fixture
def no_broadcast(spark):
    """Joins are those of large tables."""
    held = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    yield
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", held)


def test_texts_that_stay_are_not_sent(spark, no_broadcast, tmp_path):
    rnd = random.Random(4)
    texts = [" ".join(f"{rnd.getrandbits(32):x}" for _ in range(400)) for _ in range(1200)]
    rows = [(k, t) for k, t in enumerate(texts)] + [(5000 + k, texts[k]) for k in range(30)]
    rows += [(6000 + k, " ".join(texts[100 + k].split()[10:])) for k in range(30)]  # a similarity of 0.975
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/docs")
    docs = spark.read.parquet(f"{tmp_path}/docs")
    before = sent(spark)
    kept = [r.doc_id for r in simhash.keep_one(docs, (simhash.NARROW, simhash.wide())).select("doc_id").collect()]
    assert sorted(kept) == list(range(1200))
    assert sent(spark) - before < 1.5 * sum(len(t) for _, t in rows)


def test_lists_of_several_sets_equal_brute_force(spark):
    from spgraph.llm import shingle_sets

    rnd = random.Random(9)
    longs = [rnd.getrandbits(64) - (1 << 63) for _ in range(400)]
    sets = [((k << 33) + (k * 7919), sorted(rnd.sample(longs, rnd.randrange(0, 12))), 0) for k in range(90)]
    sets = [(i, tokens, rnd.randrange(len(tokens) + 1)) for i, tokens, _ in sets]
    got = defaultdict(set)
    for r in shingle_sets.rare_lists(spark.createDataFrame(sets, "id long, tokens array<long>, rare int")).collect():
        got[r.list].add(r.id)
    want = defaultdict(set)
    for i, tokens, rare in sets:
        for t in tokens[:rare]:
            want[t].add(i)
    assert {frozenset(x) for x in got.values()} == {frozenset(x) for x in want.values() if len(x) > 1}


def test_a_sieve_passes_every_key_of_its_table(spark):
    from spgraph.llm.sieve import Sieve

    keys = spark.range(3000).select(F.xxhash64("id").alias("key"), "id")
    inside = keys.where("id % 3 = 0")
    got = {r.id for r in keys.where(Sieve(inside, "key").column("key")).collect()}
    assert got >= set(range(0, 3000, 3)) and len(got) < 1100
    assert not keys.where(Sieve(inside.where("false"), "key").column("key")).count()
