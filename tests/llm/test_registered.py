"""The registered queries on awkward rows: nulls, empty and long texts, repeats, extra columns, empty tables; against plain Python."""

import hashlib
import zlib
from collections import Counter

import numpy as np
from spgraph import _tokenizer_assets
import pytest
import xxhash
from tokenizers import Tokenizer

from spgraph.llm import queries

LONG = " ".join(f"word{k % 977}" for k in range(9000))
TEXTS = [
    (1, "One two three four five six seven"), (2, "one TWO three four five six seven"), (3, None), (4, ""), (5, " \t\n "), (6, "short"), (7, LONG),
    (8, "caf\u00e9 \u00c9T\u00c9 \u4e2d\u6587 <|endoftext|> \U0001f600"), (9, LONG + " tail"), (9, LONG + " tail"), (10, "x" * 5000), (11, "a\u00a0b c\x85d"),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row long, score double, fp long, size long, data string"


@pytest.fixture(scope="module")
def awkward(spark, tmp_path_factory):
    """Two folders of tables: the awkward rows, and the same tables without rows."""
    base = tmp_path_factory.mktemp("awkward")
    docs = spark.createDataFrame([(i, t, None, None if i == 3 else "s", 0, 7, 0.5, 1, 2, "d") for i, t in TEXTS], SCHEMA).coalesce(1)
    labels = spark.createDataFrame([(i, 1, i % 2, "x") for i, _ in TEXTS] + [(None, 1, 1, "x"), (99, None, None, "x")], "doc_id long, quality int, toxic int, text string").coalesce(1)
    pages = spark.createDataFrame([(1, "http://A.net/x", "<p>a<p>b"), (1, None, None), (None, "", ""), (2, "x", "<b>1 < 2")], "page_id long, url string, html string").coalesce(1)
    vectors = spark.createDataFrame([(0, [0.5, 1.0], 1), (1, [1.0, 0.0], 1), (1, [1.0, 0.0], 1), (2, None, None), (50, [float("nan"), 0.0], 0)], "vec_id long, embedding array<float>, label int").coalesce(1)
    for name, df in (("documents", docs), ("labels", labels), ("pages", pages), ("embeddings", vectors)):
        df.write.parquet(f"{base}/rows/{name}.parquet")
        df.limit(0).write.parquet(f"{base}/none/{name}.parquet")
    return base


def run(spark, awkward, name, which="rows"):
    return queries.queries()[name](spark, f"{awkward}/{which}").collect()


@pytest.mark.parametrize("name", sorted(queries.queries()))
def test_empty_tables_give_empty_results(spark, awkward, name):
    assert run(spark, awkward, name, "none") == []


def plain_fingerprint(text):
    words = (text or "").encode().lower().split()
    shingles = [b" ".join(words[k : k + 4]) for k in range(max(1, len(words) - 3))] if words else []
    hashes = [xxhash.xxh64_intdigest(x, 42) for x in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_op3_simhash(spark, awkward):
    fps = [(i, plain_fingerprint(t)) for i, t in TEXTS]
    reach = {i: {i} for i, _ in fps}
    for _ in fps:
        for i, a in fps:
            for j, b in fps:
                if (a ^ b).bit_count() <= 4:
                    reach[i] |= reach[j]
    got = Counter((r.doc_id, r.fingerprint, r.component_id) for r in run(spark, awkward, "op3_simhash"))
    assert got == Counter((i, f"{fp:016x}", min(reach[i])) for i, fp in fps)


def test_op5_media(spark, awkward):
    def want(i, text):
        data = (text or "").encode()
        payload = data + b"\xff" * (-len(data) % 576 if data else 576)
        return i, len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:])

    rows = run(spark, awkward, "op5_media")
    assert Counter((r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in rows) == Counter(want(*x) for x in TEXTS)
    assert all(r.media_bytes >= r.payload_bytes and r.feature for r in rows)


def test_op6_token_count(spark, awkward):
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    count = lambda t: len(library.encode(t or "", add_special_tokens=False).ids)
    got = Counter((r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in run(spark, awkward, "op6_token_count"))
    assert got == Counter((i, len((t or "").encode()), count(t), count(t) > 1024) for i, t in TEXTS)


@pytest.fixture(scope="module")
def encoded():
    library = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    return [(i, [*library.encode(t or "", add_special_tokens=False).ids, 1]) for i, t in TEXTS]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_op7_token_files(spark, awkward, encoded):
    want, at = [], 0
    for i, ids in sorted(encoded):
        want.append((i, at, len(ids), crc(ids)))
        at += len(ids)
    assert sorted((r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in run(spark, awkward, "op7_token_files")) == want


def test_op9_packing(spark, awkward, encoded):
    rows = run(spark, awkward, "op9_packing")
    pieces = [(i, k // 4096, k, len(ids[k : k + 4096]), crc(ids[k : k + 4096])) for i, ids in encoded for k in range(0, len(ids), 4096)]
    assert Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows) == Counter(pieces)
    sequences = {}
    for r in sorted(rows, key=lambda r: r.offset):
        assert r.offset == sequences.get(r.sequence_id, 0)
        sequences[r.sequence_id] = r.offset + r.length
    assert max(sequences.values()) <= 4096
    assert len(sequences) <= -(-sum(p[3] for p in pieces) // 4096) + 1


def test_op2_toxicity(spark, awkward):
    rows = run(spark, awkward, "op2_toxicity")
    assert Counter(r.doc_id for r in rows) == Counter(i for i, _ in TEXTS)
    for r in rows:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0)
        assert 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5)


def test_the_other_queries_return_every_row(spark, awkward):
    assert len(run(spark, awkward, "op1_html_text")) == len(run(spark, awkward, "op4_url_lm")) == 4
    mix = run(spark, awkward, "op8_mixing")
    assert Counter(r.doc_id for r in mix) == Counter(i for i, _ in TEXTS)
    assert all(0 <= r.taken <= 3 * r.size for r in mix)
    assert [(r.query_id, r.rank, r.vec_id, r.score) for r in sorted(run(spark, awkward, "op10_topk"), key=lambda r: r["rank"])] == [(0, 1, 1, 128 * 256), (0, 2, 1, 128 * 256)]
