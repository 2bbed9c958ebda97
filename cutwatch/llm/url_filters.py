"""URL filters: explicit host and path rules first, then association rules mined by FP-growth.

Labelled URLs become transactions of tokens (host labels, path segments, query keys) and, where the label says so,
the item BAD. FP-growth finds frequent combinations; rules ``tokens -> BAD`` stay if confidence and support reach
their least values and no smaller combination of theirs is as confident. Three reductions before mining lose no such
rule: a combination is sought from ``min_count`` bad URLs on, whatever the share, so small tables do not make every
combination frequent; a token met in fewer bad URLs goes; and tokens that always come together count as one item, as a
rule needs only one of them, so the many parts of a long path do not multiply. Each choice of such tokens is a rule
again in the end. An inverted index, one row per (token, rule), matches URLs: a rule fits where as many of a URL's
distinct tokens meet it as it has. Everything runs in the JVM. The number of frequent tokens is at most tokens per URL
/ least support, so the index has a bounded size.

Nulls: a null URL, or one without ``://``, has empty host and path, no tokens, fits no rule, and gets the default
verdict 'allow'. Null or repeated page ids pass through; equal URLs get equal verdicts. Labels that are null count as
not bad; no label at all gives no mined rule. Empty tables give empty results.
"""

from __future__ import annotations

import math

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cutwatch.sources.scratch import Scratch

#: The explicit rules (verdict, host, path) of the production query.
RULES = [("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/")]
BAD = "=bad"
MIN_SUPPORT, MIN_CONFIDENCE, MIN_COUNT = 0.002, 0.8, 10
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), _UPPER, _LOWER)


def path(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def explicit(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> Column:
    """Struct (rule, verdict) of the longest rule that fits, null if none does."""
    fits = []
    for verdict, h, p in rules:
        on = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        fits.append(F.when(on, F.struct(F.lit(len(h + p)).alias("length"), F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))))
    return F.greatest(*fits, F.lit(None).cast("struct<length:int,rule:string,verdict:string>"))


def tokens(url: Column) -> Column:
    """Distinct tokens of a URL; numbers in a path count as one token."""
    labels = F.transform(F.filter(F.split(host(url), r"\."), lambda x: x != ""), lambda x: F.concat(F.lit("h:"), x))
    segment = lambda x: F.concat(F.lit("p:"), F.regexp_replace(x, r"\d+", "0"))
    parts = F.transform(F.filter(F.split(path(url), "/"), lambda x: x != ""), segment)
    query = F.regexp_extract(url, r"(?s)^[^#]*?\?([^#]*)", 1)
    keys = F.transform(F.filter(F.split(query, "&"), lambda x: x != ""), lambda x: F.concat(F.lit("q:"), F.regexp_extract(x, "(?s)^[^=]*", 0)))
    return F.array_distinct(F.concat(labels, parts, F.coalesce(keys, F.array().cast("array<string>"))))


def mine(labelled: DataFrame, url: str = "url", bad: str = "bad", min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE, min_count: int = MIN_COUNT) -> DataFrame:
    """(tokens array<string>, confidence double, support double) of the rules that stay."""
    scratch = Scratch(labelled.sparkSession, "urls")
    is_bad = F.coalesce(F.col(bad).cast("boolean"), F.lit(False))
    seen = labelled.filter(F.col(url).isNotNull()).select(F.monotonically_increasing_id().alias("row"), tokens(F.col(url)).alias("tokens"), is_bad.alias("bad"))
    seen = scratch.save(seen.filter((F.size("tokens") > 0) | F.col("bad")), "transactions")
    total = seen.count()
    least = max(min_count, math.ceil(min_support * total), 1)
    mark = F.xxhash64("row", F.lit(3))
    each = seen.select("row", "bad", F.explode("tokens").alias("token"))
    known = each.groupBy("token").agg(F.count_if("bad").alias("n_bad"), F.count(F.lit(1)).alias("n"), F.sum(mark.cast("decimal(20,0)")).alias("total"), F.bit_xor(mark).alias("mixed")).filter(F.col("n_bad") >= least)
    # equal counts and marks: the same URLs
    alike = scratch.save(known.groupBy("n", "total", "mixed").agg(F.array_sort(F.collect_list("token")).alias("members")).select(F.element_at("members", 1).alias("item"), "members"), "items")
    items = each.join(alike.select("item"), each.token == alike.item).groupBy("row").agg(F.collect_list("item").alias("items"))
    marked = F.when(F.col("bad"), F.array(F.lit(BAD))).otherwise(F.array().cast("array<string>"))
    items = seen.select("row", marked.alias("marked")).join(items, "row", "left").select(F.concat(F.coalesce("items", F.array().cast("array<string>")), "marked").alias("items"))
    items = scratch.save(items.filter(F.size("items") > 0), "mined")
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, (least - 0.5) / max(items.count(), 1)), minConfidence=min_confidence).fit(items)
    sets = scratch.save(model.freqItemsets, "itemsets")
    bare = sets.filter(~F.array_contains("items", BAD)).select(F.sort_array("items").alias("tokens"), F.col("freq").alias("n"))
    with_bad = sets.filter(F.array_contains("items", BAD)).select(F.sort_array(F.array_remove("items", BAD)).alias("tokens"), F.col("freq").alias("n_bad"))
    rules = with_bad.filter((F.size("tokens") > 0) & (F.col("n_bad") >= min_count)).join(bare, "tokens")
    rules = rules.withColumn("confidence", F.col("n_bad") / F.col("n")).filter(F.col("confidence") >= min_confidence)
    rules = scratch.save(rules.select("tokens", "confidence", (F.col("n_bad") / F.lit(max(total, 1))).alias("support")), "rules")
    # a rule goes if it without one of its tokens is as confident
    less = rules.select("tokens", "confidence", F.explode("tokens").alias("t")).select(F.col("tokens").alias("whole"), F.col("confidence").alias("c"), F.array_remove("tokens", F.col("t")).alias("tokens"))
    beaten = less.join(rules, "tokens").filter("confidence >= c").select(F.col("whole").alias("tokens")).distinct()
    left = rules.join(beaten, "tokens", "left_anti").withColumn("rule", F.monotonically_increasing_id())
    alternatives = left.select("rule", "confidence", "support", F.explode("tokens").alias("item")).join(alike, "item").groupBy("rule", "confidence", "support").agg(F.collect_list("members").alias("sets"))
    none = F.array(F.array().cast("array<string>"))
    chosen = F.aggregate("sets", none, lambda every, ms: F.flatten(F.transform(every, lambda one: F.transform(ms, lambda m: F.concat(one, F.array(m))))))
    return alternatives.select(F.explode(chosen).alias("tokens"), "confidence", "support").withColumn("tokens", F.array_sort("tokens"))


def judge(pages: DataFrame, rules: DataFrame, id: str = "page_id", url: str = "url", given: list[tuple[str, str, str]] = RULES) -> DataFrame:
    """(id, host, path, rule, verdict, mined array<string>, confidence): the explicit rule's verdict, else 'block'
    where a mined rule fits, else 'allow'; ``mined`` is the most confident mined rule that fits."""
    seen = pages.select(F.col(id).alias("_id"), F.col(url).alias("_url"), host(F.col(url)).alias("host"), path(F.col(url)).alias("path"))
    seen = seen.withColumn("_x", explicit(F.col("host"), F.col("path"), given))
    index = rules.select("tokens", "confidence", "support", F.size("tokens").alias("size"), F.explode("tokens").alias("token"))
    each = pages.filter(F.col(url).isNotNull()).select(F.col(url).alias("_url")).distinct().select("_url", F.explode(tokens(F.col("_url"))).alias("token"))
    met = each.join(index, "token").groupBy("_url", "tokens", "confidence", "support", "size").count().filter("count = size")
    best = met.groupBy("_url").agg(F.max(F.struct("confidence", "support", "tokens")).alias("_best"))
    out = seen.join(best, "_url", "left")
    verdict = F.coalesce("_x.verdict", F.when(F.col("_best").isNotNull(), "block").otherwise("allow"))
    return out.select(F.col("_id").alias(id), "host", "path", F.col("_x.rule").alias("rule"), verdict.alias("verdict"), F.col("_best.tokens").alias("mined"), F.col("_best.confidence").alias("confidence"))
