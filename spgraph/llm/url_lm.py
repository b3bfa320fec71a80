"""URL filter: rules first, then a ratio of two character models; DataFrame operations only.

URLs that a rule decides are the examples.  Their characters, in a fixed alphabet
of 40 symbols, train one model for allowed and one for blocked URLs: Markov models
of variable order, smoothed by interpolating each order with the next lower one,
in the share that the context's number of different successors suggests; contexts
seen less than ``min_context`` times are left to lower orders.  A URL's score is
the difference of the two log-likelihoods by symbol.  The threshold is calibrated
on three sixteenths of the examples, held out of the counts.

Everything learnt is keyed by at most 40^4 four-symbol strings, so the joined
table is bounded whatever the number of URLs.

Null URLs and URLs without ``://`` have an empty host and path and are judged by
the models (null: as an empty text); repeated rows are judged each; an empty table
gives an empty result; columns other than the id and the URL are ignored.  Without
examples of both kinds every score is zero and the verdict is to allow.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spgraph.storage import materialize

#: The rules, as verdict and pattern.
RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
#: Symbols that stand for themselves; digits become 0, others ~, and ^ and $ mark the ends.
KEPT = "abcdefghijklmnopqrstuvwxyz/.:?&=_%#-"
SYMBOLS = len(KEPT) + 4
ORDER = 4
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def host_and_path(url: Column) -> tuple[Column, Column]:
    """The host after the first ``://``, A-Z lower-cased, and the path; empty without one."""
    host = F.coalesce(F.regexp_extract(url, PARTS, 1), F.lit(""))
    return F.translate(host, UPPER, LOWER), F.coalesce(F.regexp_extract(url, PARTS, 2), F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest rule that fits, and its verdict; null where none does."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for said, pattern in sorted(rules, key=lambda r: len(r[1])):
        at, _, start = pattern.partition("/")
        fits = ((host == at) | host.endswith("." + at)) & path.startswith("/" + start)
        rule, verdict = F.when(fits, pattern).otherwise(rule), F.when(fits, said).otherwise(verdict)
    return rule, verdict


def _grams(url: Column) -> Column:
    """Every symbol with the three before it."""
    low = F.translate(F.coalesce(url, F.lit("")), UPPER + "0123456789", LOWER + "0" * 10)
    text = F.concat(F.lit("^" * (ORDER - 1)), F.regexp_replace(low, f"[^{KEPT.replace('-', '')}0-]", "~"), F.lit("$"))
    return F.transform(F.sequence(F.lit(1), F.length(text) - ORDER + 1), lambda i: F.substring(text, i, F.lit(ORDER)))


def model(examples: DataFrame, min_context: int = 4) -> DataFrame:
    """``(gram, allow, block)`` counts to ``(gram, ratio)``: log P(symbol | three before) under allow minus under block."""
    out = examples.withColumn("pa", F.lit(1.0)).withColumn("pb", F.lit(1.0))
    for k in range(1, ORDER + 1):
        counts = examples.groupBy(F.substring("gram", -k, k).alias("g")).agg(F.sum("allow").alias("na"), F.sum("block").alias("nb"))
        by = Window.partitionBy("c")  # the symbols after a context: at most 40 rows
        of = counts.withColumn("c", F.substring("g", 1, k - 1))
        for x in "ab":
            n = F.col(f"n{x}")
            of = of.withColumn(f"c{x}", F.sum(n).over(by)).withColumn(f"t{x}", F.sum((n > 0).cast("long")).over(by))
        joined = out.withColumn("g", F.substring("gram", -k, k)).join(of.drop("c"), "g")
        for x in "ab":
            n, c, t, p = (F.col(f"{y}{x}") for y in "nctp")
            # The lowest order leans on equal chances.
            lower = F.lit(1.0 / SYMBOLS) if k == 1 else p
            joined = joined.withColumn(f"p{x}", F.when(c >= (1 if k == 1 else min_context), (n + t * lower) / (c + t)).otherwise(lower))
        out = joined.select("gram", "pa", "pb")
    return out.select("gram", (F.log("pa") - F.log("pb")).alias("ratio"))


def scored(urls: DataFrame, ratios: DataFrame) -> DataFrame:
    """Adds ``score``, the mean ratio of a row's symbols; ``urls`` has a unique ``row``."""
    each = urls.select("row", F.explode(_grams(F.col("url"))).alias("gram"))
    sums = each.join(F.broadcast(ratios), "gram").groupBy("row").agg(F.round(F.sum("ratio") / F.count("*"), 9).alias("score"))
    return urls.join(sums, "row")


def threshold(examples: DataFrame, default: float = 0.0) -> float:
    """The score that best parts held-out examples (``verdict``, ``score``) into allow and block.

    The smallest sum of the two error rates over a histogram of bounded size;
    of equal ones the middle.
    """
    bars = examples.groupBy(F.floor(F.greatest(F.least("score", F.lit(20.0)), F.lit(-20.0)) * 100).alias("bar")).agg(F.sum((F.col("verdict") == "allow").cast("long")).alias("a"), F.sum((F.col("verdict") == "block").cast("long")).alias("b"))
    rows = sorted((r.bar, r.a, r.b) for r in bars.collect())  # at most 4,001 rows
    a, b = sum(r[1] for r in rows), sum(r[2] for r in rows)
    if not a or not b:
        return default
    below_a, below_b, best = 0, 0, []
    for k, (bar, x, y) in enumerate(rows):
        if k:
            # A cut between two bars lies midway between them.
            best.append((below_a / a + 1 - below_b / b, (rows[k - 1][0] + 1 + bar) / 200))
        below_a, below_b = below_a + x, below_b + y
    if not best:
        return default
    least = min(e for e, _ in best)
    cuts = [cut for e, cut in best if e <= least + 1e-12]
    return cuts[len(cuts) // 2]


def judge(pages: DataFrame, rules=RULES, min_context: int = 4, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """``(page_id, host, path, rule, verdict, score)`` of every row."""
    host, path = host_and_path(F.col("url"))
    split = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url")).select("page_id", "url", host.alias("host"), path.alias("path"))
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    # Rows with one URL have one score; the URL's hash decides whether it is held out.
    ruled = split.select("*", rule.alias("rule"), verdict.alias("said"), F.substring(F.md5(F.coalesce("url", F.lit(""))), 1, 1).isin("0", "1", "2").alias("held"), F.monotonically_increasing_id().alias("row"))
    ruled = materialize(ruled, "urls")
    each = ruled.select(F.explode(_grams(F.col("url"))).alias("gram"), (F.col("said").eqNullSafe("allow") & ~F.col("held")).cast("long").alias("allow"), (F.col("said").eqNullSafe("block") & ~F.col("held")).cast("long").alias("block"))
    counts = materialize(each.groupBy("gram").agg(F.sum("allow").alias("allow"), F.sum("block").alias("block")), "grams")
    both = counts.agg(F.max("allow").alias("a"), F.max("block").alias("b")).head()
    if both.a and both.b:
        ratios = materialize(model(counts, min_context), "ratios")
    else:
        ratios = counts.select("gram", F.lit(0.0).alias("ratio"))
    marked = materialize(scored(ruled, ratios).drop("url"), "scored")
    cut = threshold(marked.where("held and said is not null").select(F.col("said").alias("verdict"), "score"))
    own = F.when(F.col("score") >= cut, "allow").otherwise("block")
    return marked.select("page_id", "host", "path", "rule", F.coalesce("said", own).alias("verdict"), "score")
