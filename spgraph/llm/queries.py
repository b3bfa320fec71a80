"""The registered queries of this subpackage, each on its whole table, and their SQL."""

from __future__ import annotations

from spgraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spgraph.llm import html_text, media, mixing, packing, simhash, token_count, token_files, topk, toxicity, url_lm
from spgraph.llm.common import table


def op1_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Visible text of every page; see :func:`spgraph.llm.html_text.extract` for nulls and broken markup."""
    return html_text.extract(table(spark, sf_dir, "pages"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A score of every document's text from a machine fitted on rows that are not held out; null and empty texts get the intercept's."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    machine = toxicity.fit(docs, table(spark, sf_dir, "labels").where(~toxicity.held_out()))
    scored = toxicity.score(docs, machine)
    return scored.select("doc_id", toxicity.held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document; a null text or one without words has fingerprint zero, a component without any id no name."""
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("s0.f0"), 16, "0")).alias("fingerprint"), "component_id")


def op4_url_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host, path, rule and verdict of every URL; null or without ``://``: both empty, no rule, the models' verdict."""
    return url_lm.judge(table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def op5_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stored form of every document's text, read back; a null text is an empty one, equal texts have equal values."""
    found = media.document_media(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")


def op6_token_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every document's text as the library counts them; null and empty texts have none."""
    counts = token_count.count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
    return counts.withColumn("over_limit", F.col("n_tokens") > 1024)


def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's place in the flat id files, read from them; null and empty texts are the end id, rows without an id come last."""
    path = token_files.write_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), end_id=1)
    return token_files.read_tokens(spark, path)


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the mix takes of every document; null texts have size 0, documents without a source are one source, the last; equal rows are told apart."""
    mixed = mixing.plan_mix(table(spark, sf_dir, "documents"), weights=(5, 2, 1), max_epochs=3, seed=42)
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("times")).alias("taken"))


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every piece's place in a sequence; null and empty texts are the end id alone, repeated rows are packed each."""
    return packing.pack_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), capacity=4096, end_id=1)


def op10_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five best vectors for every fiftieth id; vectors that are null or hold null, NaN or infinity take no part, rows with a query's id are no candidates of it."""
    return topk.search(table(spark, sf_dir, "embeddings"), scale=256, k=5, every=50)


def queries() -> dict:
    found = [op1_html_text, op2_toxicity, op3_simhash, op4_url_lm, op5_media, op6_token_count, op7_token_files, op8_mixing, op9_packing, op10_topk]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {"op4_url_lm": op4_sql(), "op8_mixing": OP8, "op10_topk": OP10}


def op4_sql() -> str:
    """The URL filter: rules, the two models order by order, scores, the calibrated cut."""
    orders, last = "", "SELECT gram, CAST(1.0 / 40 AS DOUBLE) AS pa, CAST(1.0 / 40 AS DOUBLE) AS pb FROM c"
    for k in range(1, 5):
        least = 1 if k == 1 else 4
        orders += f"""
n{k} AS (SELECT right(gram, {k}) AS g, sum(na) AS na, sum(nb) AS nb FROM c GROUP BY 1),
w{k} AS (SELECT *, sum(na) OVER v AS ca, sum(nb) OVER v AS cb, sum(CAST(na > 0 AS INTEGER)) OVER v AS ta, sum(CAST(nb > 0 AS INTEGER)) OVER v AS tb
  FROM n{k} WINDOW v AS (PARTITION BY left(g, {k - 1}))),
p{k} AS MATERIALIZED (SELECT gram, CASE WHEN ca >= {least} THEN (CAST(na AS DOUBLE) + CAST(ta AS DOUBLE) * pa) / CAST(ca + ta AS DOUBLE) ELSE pa END AS pa,
  CASE WHEN cb >= {least} THEN (CAST(nb AS DOUBLE) + CAST(tb AS DOUBLE) * pb) / CAST(cb + tb AS DOUBLE) ELSE pb END AS pb
  FROM ({last}) o JOIN w{k} ON right(o.gram, {k}) = w{k}.g),"""
        last = f"SELECT gram, pa, pb FROM p{k}"
    return OP4.replace("-- orders", orders)


OP4 = r"""
WITH s AS (
  SELECT row_number() OVER () AS row, page_id, coalesce(url, '') AS url,
         translate(coalesce(regexp_extract(url, '^.*?://([^/?#]*)([^?#]*)', 1, 's'), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         coalesce(regexp_extract(url, '^.*?://([^/?#]*)([^?#]*)', 2, 's'), '') AS path
  FROM pages),
r AS MATERIALIZED (
  SELECT *, CASE WHEN (host = 'example.net' OR host LIKE '%.example.net') AND path LIKE '/en/%' THEN 'example.net/en/'
                 WHEN (host = 'example.com' OR host LIKE '%.example.com') AND path LIKE '/de/%' THEN 'example.com/de/'
                 WHEN (host = 'org' OR host LIKE '%.org') AND path LIKE '/fr/%' THEN 'org/fr/'
                 WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/%' THEN 'net/' END AS rule,
         substr(md5(url), 1, 1) IN ('0', '1', '2') AS held,
         '^^^' || regexp_replace(translate(url, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789', 'abcdefghijklmnopqrstuvwxyz0000000000'), '[^a-z/.:?&=_%#0-]', '~', 'g') || '$' AS txt
  FROM s),
f AS (SELECT *, CASE WHEN rule IN ('net/', 'example.com/de/') THEN 'block' WHEN rule IS NOT NULL THEN 'allow' END AS said FROM r),
e AS MATERIALIZED (
  SELECT row, said, held, unnest(list_transform(range(1, length(txt) - 2), lambda i: substr(txt, CAST(i AS INTEGER), 4))) AS gram FROM f),
c AS MATERIALIZED (
  SELECT gram, count(*) FILTER (WHERE said = 'allow' AND NOT held) AS na, count(*) FILTER (WHERE said = 'block' AND NOT held) AS nb FROM e GROUP BY gram),
-- orders
q AS (SELECT gram, CASE WHEN (SELECT max(na) FROM c) > 0 AND (SELECT max(nb) FROM c) > 0 THEN ln(pa) - ln(pb) ELSE 0 END AS ratio FROM p4),
m AS MATERIALIZED (SELECT row, round(sum(ratio) / count(*), 9) AS score FROM e JOIN q USING (gram) GROUP BY row),
b AS (
  SELECT CAST(floor(greatest(least(score, 20), -20) * 100) AS BIGINT) AS bar, count(*) FILTER (WHERE said = 'allow') AS a, count(*) FILTER (WHERE said = 'block') AS b
  FROM f JOIN m USING (row) WHERE held AND said IS NOT NULL GROUP BY 1),
t AS (
  SELECT bar, lag(bar) OVER w AS before, sum(a) OVER w - a AS below_a, sum(b) OVER w - b AS below_b, sum(a) OVER () AS a, sum(b) OVER () AS b
  FROM b WINDOW w AS (ORDER BY bar)),
k AS (SELECT CAST(below_a AS DOUBLE) / a + 1 - CAST(below_b AS DOUBLE) / b AS err, (before + 1 + bar) / 200.0 AS cut FROM t WHERE before IS NOT NULL AND a > 0 AND b > 0),
z AS (SELECT cut, row_number() OVER (ORDER BY cut) - 1 AS n, count(*) OVER () AS many FROM k WHERE err <= (SELECT min(err) FROM k) + 1e-12)
SELECT page_id, host, path, rule,
       coalesce(said, CASE WHEN score >= coalesce((SELECT cut FROM z WHERE n = many // 2), 0) THEN 'allow' ELSE 'block' END) AS verdict
FROM f JOIN m USING (row)
"""

OP8 = r"""
WITH d AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
         CAST('0x' || substr(md5('42:' || coalesce(CAST(doc_id AS VARCHAR), '') || ':' || coalesce(text, '')), 1, 15) AS BIGINT) AS u
  FROM documents),
s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
         CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight
  FROM d GROUP BY source),
r AS (
  SELECT *, 3 * source_size AS cap, sum(source_size) OVER () AS words, sum(weight) OVER () AS weights,
         coalesce(sum(3 * source_size) OVER (ORDER BY (3 * source_size)::DOUBLE / weight RANGE UNBOUNDED PRECEDING EXCLUDE GROUP), 0) AS caps_below,
         coalesce(sum(weight) OVER (ORDER BY (3 * source_size)::DOUBLE / weight RANGE UNBOUNDED PRECEDING EXCLUDE GROUP), 0) AS weights_below
  FROM s),
c AS (SELECT *, weight * (words - caps_below) > cap * (weights - weights_below) AS capped FROM r),
l AS (
  SELECT any_value(words) - coalesce(sum(cap) FILTER (WHERE capped), 0) AS rest,
         any_value(weights) - coalesce(sum(weight) FILTER (WHERE capped), 0) AS share FROM c),
t AS (
  SELECT source, source_size,
         CASE WHEN capped THEN CAST(cap AS DOUBLE) ELSE CAST(weight * rest AS DOUBLE) / CAST(greatest(share, 1) AS DOUBLE) END AS target
  FROM c, l),
n AS (
  SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS whole FROM t),
o AS (
  SELECT d.doc_id, d.size, n.source_size, n.target, n.whole, n.target - n.whole * n.source_size AS need,
         sum(d.size) OVER (PARTITION BY d.source ORDER BY d.u, d.doc_id NULLS FIRST, d.size ROWS UNBOUNDED PRECEDING) - d.size AS before
  FROM d JOIN n ON d.source IS NOT DISTINCT FROM n.source)
SELECT doc_id, size, source_size, target,
       CAST(size * least(3, whole + CASE WHEN need > 0 AND before + size / 2.0 <= need THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM o
"""

OP10 = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS v
  FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
p AS (
  SELECT q.vec_id AS query_id, c.vec_id,
         CAST(list_sum(list_transform(list_zip(q.v, c.v), lambda z: coalesce(z[1], 0) * coalesce(z[2], 0))) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM p)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 5
"""
