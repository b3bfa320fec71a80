"""Toxicity, SimHash, tokens, mixing and packing against brute force, with the awkward rows of every kind."""

import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
from spgraph import _tokenizer_assets
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from spgraph.llm import mixing, packing, simhash, token_count, token_files, tokens, toxicity

DDL = "doc_id long, text string, source string, lang string, score double, list string, length long, size long, u long"
LONG = "lorem ipsum " * 4000
ODD = [
    (1, "Hello, World! isn't it", "b"),
    (2, None, "a"),
    (3, "", None),
    (4, "hello, world! ISN'T it", "a"),
    (5, LONG, "a"),
    (5, LONG, "a"),
    (6, "naïve façade \u00a0 <|endoftext|> x\x1cy  two\n\n\nlines 12345 ", "c"),
    (7, " \t\r\n\x0b\x0c ", "c"),
    (8, "日本語 🙂 É\u0301", "d"),
    (None, "no id here", "b"),
    (9, "one two three four five six seven", "a"),
    (10, "one two three four five six eight", "a"),
]


def docs(spark, rows=ODD):
    return spark.createDataFrame([(i, t, s, "en", 1.0, "x", 1, 2, 3) for i, t, s in rows], DDL)


def test_byte_bpe_counts_equal_the_library(spark):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    tok = Tokenizer.from_file(path)
    got = Counter((r.doc_id, r.n_bytes, r.n_tokens) for r in token_count.count_tokens(docs(spark), path).collect())
    assert got == Counter((i, len((t or "").encode()), len(tok.encode(t or "", add_special_tokens=False).ids)) for i, t, _ in ODD)
    assert token_count.count_tokens(docs(spark, []), path).count() == 0


PIECES = st.sampled_from([" ", "  ", "\n", "\n\n", "\t", "a", "Bc", "é", "e\u0301", "1", "22", "²", "ß", "İ", "<|endoftext|>", "<|startoftext|>", "'s", "'LL", ".", "…", "\u00a0", "\x1c", "\x85", "日本", "🙂", "_", "×", "ª", "Ÿ", "the", " lorem"])


@settings(max_examples=400, deadline=None)
@given(st.lists(PIECES, max_size=14).map("".join))
def test_tokens_of_any_text_equal_the_library(text):
    counter = tokens.piece_counter(_tokenizer_assets.path("byte_bpe_50k.json"))
    encoder = tokens.word_encoder(_tokenizer_assets.path("word_bpe_49k.json"))
    assert counter.count(text) == len(counter.tok.encode(text, add_special_tokens=False).ids)
    assert np.frombuffer(encoder.ids(text), "<u4").tolist() == [*encoder.tok.encode(text, add_special_tokens=False).ids, 1]


def test_whole_tokens_are_proven_not_assumed():
    tok = tokens.load(_tokenizer_assets.path("word_bpe_49k.json"))
    whole = tokens.whole_tokens(tok)
    assert all(len(tok.model.tokenize(s)) == 1 for s in random.Random(1).sample(sorted(whole), 500))
    assert set(tok.get_vocab(with_added_tokens=False)) - whole == {s for s in tok.get_vocab(with_added_tokens=False) if len(tok.model.tokenize(s)) != 1}


def test_token_files_round_trip(spark):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    where = token_files.write_tokens(docs(spark), path, shards=3)
    got = token_files.read_tokens(spark, where, with_ids=True).orderBy("start").collect()
    want, at = [], 0
    for i, t, _ in sorted(ODD, key=lambda r: (r[0] is None, r[0] or 0)):
        ids = [*tok.encode(t or "", add_special_tokens=False).ids, 1]
        want.append((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()), ids))
        at += len(ids)
    assert [tuple(r) for r in got] == want
    manifest = token_files.manifest_of(spark, where)
    assert manifest["dtype"] == "<u2" and manifest["bases"][-1] == at
    assert token_files.read_tokens(spark, token_files.write_tokens(docs(spark, []), path)).count() == 0


def brute_fingerprint(text):
    words = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().translate(bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))))
    grams = [b" ".join(words[k : k + 4]) for k in range(len(words) - 3)] if len(words) >= 4 else [b" ".join(words)] * bool(words)
    hashes = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def components(ids, linked):
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in linked:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


@pytest.mark.parametrize("block", [4, 4096])
def test_simhash_components_equal_brute_force(spark, block):
    rnd = random.Random(5)
    base = [[f"w{rnd.randrange(900)}" for _ in range(rnd.choice([3, 12, 60, 200]))] for _ in range(12)]
    rows = [(i, t) for i, t, _ in ODD if i not in (None, 5)]
    for k in range(220):
        words = list(base[k % 12])
        for _ in range(rnd.choice([0, 0, 1, 1, 2])):
            words[rnd.randrange(len(words))] = f"w{rnd.randrange(900)}"
        rows.append((100 + k, " ".join(words)))
    frame = spark.createDataFrame([(i, t, "s", "en", 1.0, "x", 1, 2, 3) for i, t in rows], DDL)
    got = {r.doc_id: (r.s0.f0 % (1 << 64), r.component_id) for r in simhash.near_duplicates(frame, block=block).collect()}
    fp = {i: brute_fingerprint(t) for i, t in rows}
    ids = sorted(fp)
    want = components(ids, [(a, b) for a in ids for b in ids if a < b and (fp[a] ^ fp[b]).bit_count() <= 4])
    assert got == {i: (fp[i], want[i]) for i in ids}


def test_simhash_empty_and_repeated(spark):
    assert simhash.near_duplicates(docs(spark, [])).count() == 0
    kept = simhash.keep_one(docs(spark)).collect()
    assert Counter(r.doc_id for r in kept) == Counter([1, 2, 5, 6, 8, 9, 10, None]) or len({r.doc_id for r in kept}) == len(kept)
    assert sum(r.doc_id == 5 for r in kept) == 1 and {2, 3, 7} & {r.doc_id for r in kept} == {2}


def test_wide_fingerprints_link_similar_texts_and_no_others(spark):
    rnd = random.Random(3)
    rows = []
    for k in range(40):
        words = [f"v{rnd.randrange(5000)}" for _ in range(300)]
        rows.append((2 * k, " ".join(words)))
        for at in rnd.sample(range(300), 4):
            words[at] = f"v{rnd.randrange(5000)}"
        rows.append((2 * k + 1, " ".join(words)))
    frame = spark.createDataFrame([(i, t, "s", "en", 1.0, "x", 1, 2, 3) for i, t in rows], DDL)
    got = {r.doc_id: r.component_id for r in simhash.near_duplicates(frame, (simhash.NARROW, simhash.wide())).collect()}
    assert all(c in (i, i - i % 2) for i, c in got.items())
    assert sum(got[2 * k + 1] == 2 * k for k in range(40)) >= 38


def shingle_set(text, width=5):
    words = (text or "").lower().split()
    return {" ".join(words[k : k + width]) for k in range(max(1, len(words) - width + 1))} if words else set()


@pytest.mark.parametrize("block", [4, 4096])
def test_wide_links_equal_brute_force_on_shingle_sets(spark, block):
    rnd = random.Random(8)
    texts = []
    for n in [*range(5, 13)] * 4 + [40, 90, 150, 300] * 3:
        words = [f"u{rnd.randrange(9000)}" for _ in range(n)]
        texts.append(" ".join(words))
        texts.append(" ".join(words[:-1]))
        for cut in (0.02, 0.08, 0.11, 0.13, 0.2, 0.3):  # ends cut off: similarities of about 1 - cut
            texts.append(" ".join(words[max(1, round(n * cut)) :]))
    texts += ["a b c d e f g h", "x b c d e f g h", "a b c d e f g y"]  # three of four shingles in common
    frame = spark.createDataFrame([(i, t, "s", "en", 1.0, "x", 1, 2, 3) for i, t in enumerate(texts)], DDL)
    got = {r.doc_id: r.component_id for r in simhash.near_duplicates(frame, (simhash.wide(),), block=block).collect()}
    sets, ids = [shingle_set(t) for t in texts], range(len(texts))
    assert got == components(ids, [(a, b) for a in ids for b in ids if a < b and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])])


def brute_mix(rows, weights=(5, 2, 1), seed=42):
    size = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    total = defaultdict(int)
    for _, t, s in rows:
        total[s] += size(t)
    order = sorted(total, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: weights[k % 3] for k, s in enumerate(order)}
    words, capped = sum(total.values()), set()
    while True:
        rest, share = words - sum(3 * total[s] for s in capped), sum(w for s, w in weight.items() if s not in capped)
        over = {s for s in order if s not in capped and weight[s] * rest > 3 * total[s] * share}
        if not over or over | capped == set(order):
            break
        capped |= over
    target = {s: float(3 * total[s]) if s in capped else weight[s] * rest / max(share, 1) for s in order}
    return total, target


@pytest.mark.parametrize("words", [500_000_000, 3_000_000_000_000])
def test_targets_of_many_words(spark, words):
    """Weight times words exceeds 32 bits while the words alone do not, and both do."""
    sized = spark.createDataFrame([(1, "a", words, 0), (2, "b", words, 0), (3, "c", words, 0)], "doc_id long, source string, size long, u long")
    got = {r.source: (r.target, r.whole) for r in mixing.targets(sized, (5, 2, 1), 3).collect()}
    assert got == {"a": (pytest.approx(words * 15 / 8), 1), "b": (pytest.approx(words * 6 / 8), 0), "c": (pytest.approx(words * 3 / 8), 0)}


def test_mixing_reaches_its_targets(spark):
    rnd = random.Random(2)
    rows = [(k, " ".join("w" * rnd.randrange(1, 9) for _ in range(rnd.randrange(0, 60))), rnd.choice("aaaaaaabcd") if k % 11 else None) for k in range(1500)]
    rows += ODD[:4]
    frame = docs(spark, rows)
    got = mixing.plan_mix(frame).collect()
    total, target = brute_mix(rows)
    taken, largest = defaultdict(int), max(r.size for r in got)
    for r in got:
        assert r.source_size == total[r.source] and r.target == pytest.approx(target[r.source]) and 0 <= r.times <= 3
        taken[r.source] += r.size * r.times
    assert all(abs(taken[s] - target[s]) <= largest for s in total)
    again = mixing.plan_mix(frame.repartition(7)).collect()
    assert Counter(map(tuple, got)) == Counter(map(tuple, again))
    made = mixing.mix(frame)
    assert made.columns == frame.columns
    assert Counter(r.doc_id for r in made.collect()) == sum((Counter({r.doc_id: r.times}) for r in got if r.times), Counter())


def test_mixing_of_nothing(spark):
    assert mixing.plan_mix(docs(spark, [])).count() == 0
    assert [r.times for r in mixing.plan_mix(docs(spark, [(1, None, "a"), (2, "", None)])).collect()] == [0, 0]


def test_packing_places_every_piece(spark):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    got = packing.pack_documents(docs(spark), path, capacity=64).collect()
    want = Counter()
    for i, t, _ in ODD:
        ids = [*tok.encode(t or "", add_special_tokens=False).ids, 1]
        for piece, at in enumerate(range(0, len(ids), 64)):
            part = ids[at : at + 64]
            want[i, piece, at, len(part), zlib.crc32(np.array(part, "<u4").tobytes())] += 1
    assert Counter(tuple(r)[:5] for r in got) == want
    check_sequences(got, 64)
    assert packing.pack_documents(docs(spark, []), path).count() == 0


def check_sequences(rows, capacity):
    own = defaultdict(list)
    for r in rows:
        own[r.sequence_id].append((r.offset, r.length))
    for places in own.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= capacity
    return len(own)


@settings(max_examples=150, deadline=None)
@given(st.dictionaries(st.integers(1, 40), st.integers(1, 30), max_size=25))
def test_plan_is_a_packing(counts):
    plan = packing.Plan(counts, 40)
    assert {n: int(plan.taken[n]) for n in counts} == counts
    used = Counter()
    ends = defaultdict(list)
    order = sorted(plan.runs)
    for k, (length, first, sequence, offset) in enumerate(order):
        last = order[k + 1][1] if k + 1 < len(order) and order[k + 1][0] == length else counts[length]
        for s in range(sequence, sequence + last - first):
            used[s] += length
            ends[s].append((offset, length))
    assert all(v <= 40 for v in used.values())
    for places in ends.values():
        places.sort()
        assert all(a + n == b for (a, n), (b, _) in zip(places, places[1:])) and places[0][0] == 0
    # No packing needs fewer than the words allow, nor fewer than there are pieces over half.
    least = max(-(-sum(n * c for n, c in counts.items()) // 40), sum(c for n, c in counts.items() if n > 20))
    assert len(used) == plan.sequences
    assert least <= plan.sequences <= least * 3 // 2 + 1


def test_exact_complements_fill_sequences():
    plan = packing.Plan({30: 4, 10: 2, 5: 2, 4: 1, 3: 2}, 40)
    assert plan.sequences == 4


def test_machine_learns_pairs():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 2, (3000, 6))
    y = (x[:, 0] & x[:, 1]) ^ 0
    rows = [np.flatnonzero(r) for r in x]
    machine = toxicity.Machine(np.arange(6)).fit(rows[:2000], y[:2000])
    assert ((machine.raw(rows[2000:]) > 0) == y[2000:]).mean() > 0.99


def test_toxicity_scores(spark):
    rnd = random.Random(4)
    rows, labels = [], []
    for k in range(900):
        words = [f"w{rnd.randrange(300)}" for _ in range(rnd.randrange(5, 80))]
        bad = k % 3 == 0
        if bad:
            words[rnd.randrange(len(words)) : 0] = ["badword", "grouping"]
        elif k % 3 == 1:
            words.append(rnd.choice(["badword", "grouping"]))  # alone it is harmless
        rows.append((k, " ".join(words), "s"))
        labels.append((k, int(bad)))
    labels += [(None, 1), (5000, 1), (3, None)]
    rows += [(5, None, "s"), (6000, "", "s")]
    frame, marks = docs(spark, rows), spark.createDataFrame(labels, "doc_id long, toxic int")
    machine = toxicity.fit(frame, marks.where(~toxicity.held_out()))
    got = toxicity.score(frame.select("doc_id", "text"), machine).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 for r in got)
    held = [r for r in got if r.doc_id is not None and r.doc_id < 900 and r.text and zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert sum((r.score >= 0.5) == (r.doc_id % 3 == 0) for r in held) >= 0.97 * len(held)
    kept = toxicity.drop_toxic(frame, marks)
    assert kept.columns == frame.columns and kept.where("text is null or text = ''").count() == 2
    assert toxicity.fit(frame, marks.where("toxic = 5")) is None
    assert toxicity.score(docs(spark, []).select("doc_id", "text"), None).count() == 0


def test_machine_learns_terms_that_tell_nothing_alone(spark):
    """The label is that exactly one of two words is there: either alone is as common in both labels."""
    rnd = random.Random(9)
    rows, labels = [], []
    for k in range(3000):
        has = rnd.random() < 0.5, rnd.random() < 0.5
        words = [f"w{rnd.randrange(200)}" for _ in range(8)] + ["alpha"] * has[0] + ["omega"] * has[1]
        rnd.shuffle(words)
        rows.append((k, " ".join(words), "s"))
        labels.append((k, int(has[0] != has[1])))
    frame, marks = docs(spark, rows), spark.createDataFrame(labels, "doc_id long, toxic int")
    machine = toxicity.fit(frame, marks.where(~toxicity.held_out()))
    held = [r for r in toxicity.score(frame.select("doc_id", "text"), machine).collect() if zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert np.mean([(r.score >= 0.5) == bool(labels[r.doc_id][1]) for r in held]) >= 0.95


def test_score_equals_a_loop_over_pairs():
    rng = np.random.default_rng(5)
    machine = toxicity.Machine(np.arange(9), factors=3)
    machine.bias, machine.w, machine.v = 0.3, rng.normal(size=9), rng.normal(size=(9, 3))
    rows = [np.flatnonzero(r) for r in rng.integers(0, 2, (40, 9))] + [np.zeros(0, np.int64)]
    want = [0.3 + sum(machine.w[i] for i in r) + sum(float(machine.v[i] @ machine.v[j]) for i in r for j in r if i < j) for r in rows]
    assert machine.raw(rows) == pytest.approx(want)


def test_simhash_rows_without_an_id_link_others(spark, monkeypatch):
    """Fingerprints 0, 15 and 255 chain; the middle one has no id.  A component without ids has no name."""
    prints = {"a": 0x0, "b": 0xF, "c": 0xFF, "d": 0xFFFF << 40}
    frame = spark.createDataFrame([(k, prints[t], i) for k, (i, t) in enumerate([(1, "a"), (None, "b"), (3, "c"), (None, "d"), (3, "c")])], "row long, f0 long, doc_id long")
    made = frame.select("row", "doc_id", F.struct(F.col("f0").alias("fp"), "f0").alias("s0"))
    monkeypatch.setattr(simhash, "fingerprints", lambda *_: made)
    got = [(r.doc_id, r.s0.f0, r.component_id) for r in simhash.near_duplicates(docs(spark)).collect()]
    assert Counter(got) == Counter([(1, 0x0, 1), (None, 0xF, 1), (3, 0xFF, 1), (3, 0xFF, 1), (None, 0xFFFF << 40, None)])


def test_mixing_of_equal_rows_ends_within_a_document(spark):
    frame = docs(spark, [(7, "w " * 10, "a")] * 1000 + [(k, "w " * 10, "b") for k in range(2000)])
    got = mixing.plan_mix(frame).groupBy("source").agg(F.sum(F.col("size") * F.col("times")).alias("taken"), F.max("target").alias("target"), F.max("times").alias("most")).collect()
    assert len(got) == 2 and all(abs(r.taken - r.target) <= 10 and r.most <= 3 for r in got)


def test_plans_are_no_worse_than_best_fit():
    rnd = random.Random(6)
    some = [dict(Counter(rnd.randrange(1, 4097) for _ in range(300))), dict.fromkeys(range(1, 4097), 3), {n: rnd.randrange(1, 60) for n in range(700, 2600)}]
    some += [dict(Counter(rnd.choice([rnd.randrange(1, 200), rnd.randrange(1, 4097)]) for _ in range(2000))) for _ in range(4)]
    for counts in some:
        assert packing.best_plan(counts, 4096).sequences <= packing.Plan(counts, 4096, arity=1).sequences


def test_held_out_rule(spark):
    got = {r.doc_id: r.h for r in spark.range(200).select("id").withColumnRenamed("id", "doc_id").withColumn("h", toxicity.held_out()).collect()}
    assert got == {k: zlib.crc32(str(k).encode()) % 5 == 0 for k in range(200)}


