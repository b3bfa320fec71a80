"""HTML, URLs, media and top-k, and the registered queries on small tables."""

import hashlib
import math
import random
import re
import time
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from spgraph.llm import html_text, media, queries, topk, url_lm


@pytest.mark.parametrize(
    ("html", "text"),
    [
        (None, ""),
        ("", ""),
        ("plain &amp; simple", "plain & simple"),
        ("<p>one<p>two", "one\n\ntwo"),
        ("<div>a</div><div>b</div>", "a\nb"),
        ("a<br>b<br><br>c", "a\nb\n\nc"),
        ("<ul><li>x<li>y<ol start=3><li>q<li>r</ol></ul>", "• x\n• y\n  3. q\n  4. r"),
        ("<table><tr><td>a<td>bbb<tr><td>cc<td>d</table>", "a   bbb\ncc  d"),
        ("<table><tr><td rowspan=2>R<td>1<tr><td>2</table>", "R  1\n   2"),
        ("<table><tr><td colspan=2>wide<tr><td>a<td>b</table>", "wide\na  b"),
        ("<table>stray<tr><td>c</table>", "stray\n\nc"),
        ("<pre> x\n  y</pre>", " x\n  y"),
        ("<title>T</title><style>.z{display:none}</style><p class=z>no</p><p>yes", "yes"),
        ("<p hidden>no<p style='DISPLAY: none'>no<p style='visibility:hidden'>no <b style='visibility:visible'>yes</b>", "yes"),
        ("<script>var a='</p>';</script><template>no</template>yes", "yes"),
        ("<details><summary>s</summary>no</details><details open><summary>t</summary>yes</details>", "s\nt\nyes"),
        ("<b>bold<p>para</b> goes on", "bold\n\npara goes on"),
        ("<select><option>a<option selected>b</select>", "b"),
        ("a < b <3 </ x", "a < b <3 </ x"),
        ("<!-- no --><![CDATA[no]]><?no?>yes", "yes"),
        ("<dl><dt>T<dd>D</dl>", "T\n    D"),
        ("<h1>H</h1>t<blockquote>q</blockquote>", "H\n\nt\n\n    q"),
        ("<a href=x>l</a><img src=y alt=z>  m", "l m"),
    ],
)
def test_rendering(html, text):
    assert html_text.render(html) == text


def test_rendering_survives_anything():
    rnd = random.Random(1)
    bits = ["<", ">", "<p", "</p>", "<table>", "<tr>", "<td>", "</table>", "<ul>", "<li>", "</li>", "<b>", "</b>", "x", " ", '"', "'", "=", "<!--", "-->", "<script>", "</script>", "&lt;", "&#0;", "<select>", "<pre>", "</", "<style>p{", "<caption>", "<col>", "<tbody>"]
    for _ in range(3000):
        html_text.render("".join(rnd.choice(bits) for _ in range(rnd.randrange(60))))
    assert html_text.render("<div>" * 50_000 + "deep") == "deep"
    assert "end" in html_text.render("<table><tr><td>" * 3000 + "end")


def test_rendering_of_long_and_deep_pages():
    deep = "<span>" * 400 + "<script>var a = '<p>no'</script><style>p{}</style>yes"
    assert html_text.render(deep) == "yes"
    for page in ("<title>" * 60_000, "<title" * 60_000, "<style>" + "a" * 400_000 + "</style>x", "<style>" + "a{" * 200_000 + "</style>x", "<style>" + "/*" * 200_000 + "</style>x"):
        began = time.perf_counter()
        html_text.render(page), html_text.title(page)
        assert time.perf_counter() - began < 5  # seconds; quadratic scans took a minute or more


def test_style_rules_equal_a_pattern():
    rnd = random.Random(2)
    for _ in range(3000):
        sheet = "".join(rnd.choice("ab{}/*") for _ in range(rnd.randrange(25)))
        assert html_text.rules(sheet) == re.findall(r"([^{}]+)\{([^{}]*)\}", re.sub(r"/\*.*?\*/", "", sheet, flags=re.S))


def test_extract_keeps_every_row(spark):
    rows = [(1, "<title> A  b </title>c"), (1, "<title> A  b </title>c"), (None, None), (2, ""), (3, "<p>" + "long " * 30_000)]
    frame = spark.createDataFrame([(i, h, "t", "x") for i, h in rows], "page_id long, html string, title string, text string")
    got = html_text.extract(frame).collect()
    assert sorted((r.page_id or 0, r.title, len(r.text)) for r in got) == [(0, "", 0), (1, "A b", 1), (1, "A b", 1), (2, "", 0), (3, "", 149_999)]
    assert html_text.extract(frame.limit(0)).count() == 0


URLS = [
    ("http://a.example.net/en/1", "a.example.net", "/en/1", "example.net/en/", "allow"),
    ("http://Example.NET/en/", "example.net", "/en/", "example.net/en/", "allow"),
    ("https://x.net/en/1?a=/b", "x.net", "/en/1", "net/", "block"),
    ("https://x.net", "x.net", "", None, None),
    ("https://x.net?q://y", "x.net", "", None, None),
    ("http://www.example.com/de/x#f", "www.example.com", "/de/x", "example.com/de/", "block"),
    ("http://notexample.com/de/x", "notexample.com", "/de/x", None, None),
    ("http://a.org/fr/1", "a.org", "/fr/1", "org/fr/", "allow"),
    ("http://a.org/FR/1", "a.org", "/FR/1", None, None),
    ("no scheme", "", "", None, None),
    ("", "", "", None, None),
    (None, "", "", None, None),
    ("a\nb://É.net/x", "É.net", "/x", "net/", "block"),
]


def test_url_rules(spark):
    rows = [(k, u, "h", "p", "r", "v", 1, "g") for k, (u, *_) in enumerate(URLS)] + [(0, URLS[0][0], "h", "p", "r", "v", 1, "g")]
    frame = spark.createDataFrame(rows, "page_id long, url string, host string, path string, rule string, verdict string, row long, gram string")
    got = url_lm.judge(frame).collect()
    assert len(got) == len(rows)
    for r in got:
        _, host, path, rule, verdict = URLS[r.page_id]
        assert (r.host, r.path, r.rule) == (host, path, rule)
        assert r.verdict == verdict if verdict else r.verdict in ("allow", "block")
    assert url_lm.judge(frame.limit(0)).count() == 0
    assert {r.verdict for r in url_lm.judge(frame.where("url is null")).collect()} == {"allow"}


def test_url_model_equals_brute_force_and_generalises(spark):
    rnd = random.Random(6)
    word = lambda a: "".join(rnd.choice(a) for _ in range(8))
    good = [f"http://{word('aeioulmn')}.org/fr/{word('aeioulmn')}" for _ in range(300)]
    bad = [f"http://{word('xzqkwjvp')}.net/{word('xzqkwjvp')}" for _ in range(300)]
    open_ = [(f"http://{word('aeioulmn')}.com/{word('aeioulmn')}", "allow") for _ in range(60)] + [(f"http://{word('xzqkwjvp')}.com/{word('xzqkwjvp')}", "block") for _ in range(60)]
    urls = good + bad + [u for u, _ in open_]
    frame = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r.page_id: r for r in url_lm.judge(frame).collect()}
    assert sum(got[600 + k].verdict == v for k, (_, v) in enumerate(open_)) >= 117

    def grams(u):
        t = "^^^" + re.sub(r"[^a-z/.:?&=_%#0-]", "~", re.sub(r"[0-9]", "0", u.lower())) + "$"
        return [t[k : k + 4] for k in range(len(t) - 3)]

    counts = {s: {} for s in ("allow", "block")}
    for side, own in (("allow", good), ("block", bad)):
        for u in own:
            if hashlib.md5(u.encode()).hexdigest()[0] not in "012":
                for g in grams(u):
                    for k in range(1, 5):
                        counts[side][g[-k:]] = counts[side].get(g[-k:], 0) + 1
    after = {s: {} for s in counts}
    for s, own in counts.items():
        for g, n in own.items():
            c = after[s].setdefault((len(g), g[:-1]), [0, 0])
            c[0], c[1] = c[0] + n, c[1] + 1

    def chance(s, g):
        p = 1 / url_lm.SYMBOLS
        for k in range(1, 5):
            n, t = after[s].get((k, g[-k:][:-1]), (0, 0))
            if n >= (1 if k == 1 else 4):
                p = (counts[s].get(g[-k:], 0) + t * p) / (n + t)
        return p

    for k in rnd.sample(range(len(urls)), 40):
        own = grams(urls[k])
        want = sum(math.log(chance("allow", g)) - math.log(chance("block", g)) for g in own) / len(own)
        assert got[k].score == pytest.approx(want, abs=1e-8)


def test_media_round_trip(spark):
    texts = [(1, "abc"), (2, None), (3, ""), (4, "é" * 5000), (5, "abc"), (None, "x" * 576), (6, "y" * 577)]
    frame = spark.createDataFrame([(i, t, "d", b"m", "f") for i, t in texts], "doc_id long, text string, digest string, media binary, feature string")
    got = media.document_media(frame).collect()
    want = []
    for i, t in texts:
        data = (t or "").encode()
        payload = data + b"\xff" * (max(1, -(-len(data) // 576)) * 576 - len(data))
        stored = media.encode_image(payload)
        assert media.decode_image(stored) == payload
        want.append((i, len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(stored), hashlib.sha256(stored).hexdigest(), media.feature(payload), str(len(data)), 0))
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)
    assert media.document_media(frame.limit(0)).count() == 0
    with pytest.raises(ValueError, match="whole"):
        media.decode_image(stored[:-1])


def test_sequences_keep_order_and_captions(spark):
    page = "<p>before <img src='sha256:AA' alt=alt1> between</p><figure><img src=u.png><figcaption>cap <b>two</b></figcaption></figure>after<p hidden><img src=no></p>"
    frame = spark.createDataFrame([(1, page), (2, None), (3, "text only")], "page_id long, html string")
    made = media.sequences(frame)
    facts = spark.createDataFrame([("aa", 7)], "digest string, size int")
    got = {r["id"]: [(x.position, x.kind, x.text, x.src, x.caption, x.payload and x.payload["size"]) for x in r["items"]] for r in media.assemble(media.resolve(made, facts)).collect()}
    assert got == {
        1: [(0, "text", "before", None, None, None), (1, "media", None, "sha256:AA", "alt1", 7), (2, "text", "between", None, None, None), (3, "media", None, "u.png", "cap two", None), (4, "text", "after", None, None, None)],
        3: [(0, "text", "text only", None, None, None)],
    }


def brute_top(rows, k=5):
    keep = [(i, [math.floor(256 * float(np.float32(x))) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = set()
    for q, a in {i: min(b for j, b in keep if j == i) for i, _ in keep if i % 50 == 0}.items():
        scored = sorted((-sum(x * y for x, y in zip(a, b)), i) for i, b in keep if i != q)[:k]
        out |= {(q, r + 1, i, -s) for r, (s, i) in enumerate(scored)}
    return out


@pytest.mark.parametrize("block", [16, 8192])
def test_top_k_equals_brute_force(spark, block):
    rng = np.random.default_rng(1)
    rows = [(k, rng.normal(0, 0.3, 7).tolist()) for k in range(160)]
    rows += [(200 + k, rows[3][1]) for k in range(9)] + [(50, rows[50][1]), (300, [0.0] * 7), (301, None), (302, [1.0, None, 1.0]), (350, [float("nan")] * 7), (400, [float("inf")] * 7), (None, [1.0] * 7), (303, [0.5, 0.5]), (304, [])]
    frame = spark.createDataFrame([(i, v, 0, 1, "x") for i, v in rows], "vec_id long, embedding array<float>, block int, rank int, v string")
    ready = topk.quantized(frame)
    got = topk.top_k(ready, ready.where(F.col("vec_id") % 50 == 0), 5, block=block, query_block=3)
    assert {tuple(r) for r in got.collect()} == brute_top(rows)
    assert topk.search(frame.limit(0)).count() == 0


def test_walks_end_early_on_skewed_vectors():
    """Where a few rows are far longer than the rest, the bound ends a walk after a small share of the rows."""
    rng = np.random.default_rng(3)
    rows = np.floor(rng.normal(0, 40, (8192, 16)) * rng.pareto(1.2, (8192, 1))).astype(np.int64)
    lists, met = topk.Lists(np.arange(8192), rows), []
    for q in range(0, 8192, 512):
        ids, scores = lists.top(q, rows[q], 5, met)
        others = [int(i) for i in np.lexsort((np.arange(8192), -(rows @ rows[q]))) if i != q][:5]
        assert ids.tolist() == others and scores.tolist() == [int(rows[i] @ rows[q]) for i in others]
    assert np.mean(met) < 0.2 * 8192


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_registered_query_equals_its_sql(spark, tiny, name):
    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    found = con.execute(queries.oracle_sql()[name])
    names = [c[0] for c in found.description]
    want = sorted(map(str, (tuple(r) for r in found.fetchall())))
    df = queries.queries()[name](spark, tiny)
    assert sorted(names) == sorted(df.columns)
    assert sorted(str(tuple(r[c] for c in names)) for r in df.collect()) == want


def test_pipeline(spark, tiny):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["clean", "near_dedup", "target_weights", "sequences"]
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, docs, tiny)
        assert after.columns == docs.columns, name
        docs = after
    whole = corpus_pipeline.run(spark, tiny)
    assert whole.count() >= docs.count() > 0
    fill = whole.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    assert fill.where("n > 4096").count() == 0
