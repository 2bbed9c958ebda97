"""Quality rules whose cutoffs adapt to each language and source.

Every text gets integer statistics in one Arrow pass. Rates (per mille of words or letters) are summarised per
(language, source) by a logarithmic-bucket quantile sketch: bucket ``ceil(log_g(rate))`` and a count. Such sketches
merge by adding counts, so a stratum with too few texts uses the merged sketch of its language, and a language with
too few that of the corpus.

A text is rejected where a rate passes the upper fence of its stratum: the median and ``WIDE`` times the distance from
there to the quantile ``UPPER``, so more than a third of a stratum may be bad without moving it. No fixed cutoff stands
beside it; ``NOISE``, a few per mille, only stands in where a stratum has (nearly) no spread, and a text's count must
pass what the fence gives by ``CHANCE`` standard deviations of chance, so short texts are not rejected for one or two
occurrences. ``decisions`` tells which strata the sketches fence, and which texts that decides.

Nulls: a null text counts as empty; null language or source is the stratum ''. Repeated rows count and return as often
as they occur. An empty table gives an empty result. Columns beside those named are never touched.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch.llm.words import fresh, utf8
from cutwatch.sources.scratch import Scratch

#: Symbols whose use is counted.
SYMBOLS = "#*$%&|<>"
#: Ratio of neighbouring bucket bounds: quantiles are right within 1 %.
GAMMA = 1.02
#: Texts that a stratum needs to be judged by its own sketch.
MIN_TEXTS = 30
#: Fixed cutoffs, per mille, that ``decisions`` compares the fences with; no verdict uses them.
FIXED = {"symbol_rate": 100, "dup_line_rate": 500, "repeat_rate": 200, "echo_rate": 150, "shout_rate": 400}
#: The quantile that sets the upper fence, and the fence's distance from the median in distances to it: about 2.9
#: standard deviations where rates are normal.
UPPER, WIDE = 0.625, 9
#: Upper fence of a stratum without spread, per mille; chance repeats of windows grow with a text's length.
NOISE = dict.fromkeys(FIXED, 5) | {"repeat_rate": 50}
#: Standard deviations of chance (Poisson) that a text's count must pass the fence by.
CHANCE = 3
#: Counts that one occurrence adds: a repeated window is found twice, and covers ten words.
UNIT = {"repeat_rate": 10}

STATS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, n_echo_words long, n_capitals long"
_SEPARATORS = b" \t\n\x0b\x0c\r"
_CAPITALS = bytes(range(65, 91))


def repeated_words(words: list, width: int = 5) -> int:
    """Words that lie in a window of ``width`` words found twice or more in the text, the first included."""
    windows = list(zip(*(words[i:] for i in range(width)), strict=False))
    if len(set(windows)) == len(windows):
        return 0
    times = Counter(windows)
    covered = end = 0
    for at, window in enumerate(windows):
        if times[window] > 1:
            covered += at + width - max(at, end)
            end = at + width
    return covered


def text_stats(raw: bytes) -> tuple[int, ...]:
    """The columns of ``STATS`` of one UTF-8 text."""
    words = raw.split()
    n_chars = len(raw) - len(raw.translate(None, _SEPARATORS))
    lines = [x for x in raw.split(b"\n") if x.strip(_SEPARATORS)]
    return (
        len(words),
        len(raw.decode("utf-8", "replace")) - n_chars,
        len(raw) - len(raw.translate(None, SYMBOLS.encode())),
        len(lines) - len(set(lines)),
        repeated_words(words),
        len(lines),
        sum(map(bytes.__eq__, words, words[1:])),
        len(raw) - len(raw.translate(None, _CAPITALS)),
    )


def _stats(texts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
    names = [x.split()[0] for x in STATS.split(", ")]
    for batch in texts:
        yield pd.DataFrame([text_stats(bytes(x)) for x in batch], columns=names, dtype="int64")


#: Each rate is 1000 * part // whole.
RATES = {
    "symbol_rate": ("n_symbols", "n_words"),
    "dup_line_rate": ("n_dup_lines", "n_lines"),
    "repeat_rate": ("n_repeat_words", "n_words"),
    "echo_rate": ("n_echo_words", "n_words"),
    "shout_rate": ("n_capitals", "word_chars"),
}


def _rate(name: str) -> Column:
    part, whole = RATES[name]
    return F.floor(F.col(part) * 1000 / F.greatest(F.col(whole), F.lit(1))).cast("long")


def sketch(stats: DataFrame, keys: list[str]) -> DataFrame:
    """Quantile sketches of all rates per ``keys``: rows (keys, rate, bucket, n). Summing n merges them.

    Bucket -1 holds zeros; bucket b > -1 holds rates in (GAMMA^(b-1), GAMMA^b].
    """
    each = F.explode(F.array(*(F.struct(F.lit(r).alias("rate"), _rate(r).alias("v")) for r in RATES))).alias("m")
    bucket = F.when(F.col("m.v") <= 0, -1).otherwise(F.ceil(F.log(F.col("m.v").cast("double")) / F.log(F.lit(GAMMA)))).cast("int")
    return stats.select(*keys, each).groupBy(*keys, F.col("m.rate").alias("rate"), bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


def fences(leaf: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, one column per rate) for every stratum of ``leaf``, sketches of ``sketch``; all keys first to last
    are dropped from the right until a stratum holds ``MIN_TEXTS`` texts."""
    strata = leaf.select(*keys).distinct()
    out = None
    for depth in range(len(keys), -1, -1):
        level = keys[:depth]
        merged = leaf.groupBy(*level, "rate", "bucket").agg(F.sum("n").alias("n"))
        w = W.partitionBy(*level, "rate")
        ranked = merged.withColumn("upto", F.sum("n").over(w.orderBy("bucket"))).withColumn("total", F.sum("n").over(w))
        value = F.when(F.col("bucket") < 0, 0.0).otherwise(F.pow(F.lit(GAMMA), F.col("bucket")))
        at = lambda q: F.min(F.when(F.col("upto") >= F.lit(q) * F.col("total"), value))
        quantiles = ranked.groupBy(*level, "rate").agg(at(0.5).alias("q50"), at(UPPER).alias("qup"), F.max("total").alias("total"))
        noise = F.element_at(F.create_map(*(F.lit(x) for kv in NOISE.items() for x in kv)), F.col("rate"))
        fence = F.greatest(F.col("q50") + WIDE * (F.col("qup") - F.col("q50")), noise.cast("double"))
        wide = quantiles.groupBy(*level).agg(*(F.max(F.when(F.col("rate") == r, fence)).alias(r) for r in RATES), F.max("total").alias("total"))
        wide = wide.filter((F.col("total") >= MIN_TEXTS) | F.lit(depth == 0)).select(*level, F.struct(*RATES).alias(f"f{depth}"))
        out = strata if out is None else out
        out = out.join(wide, level, "left") if level else out.join(F.broadcast(wide), F.lit(True), "left")
    return out.select(*keys, F.coalesce(*(f"f{d}" for d in range(len(keys), -1, -1))).alias("_fence"))


def _over(r: str, fixed: bool = False, at: str = "", fence: str = "_fence") -> Column:
    """Whether a text passes the fence of its stratum at rate ``r``; ``at`` stands before the names of its statistics."""
    if fixed:
        return _rate(r) > FIXED[r]
    part, whole = (F.col(at + c) / UNIT.get(r, 1) for c in RATES[r])
    due = F.coalesce(F.col(f"{fence}.{r}"), F.lit(float(NOISE[r]))) * whole / 1000
    return part > due + CHANCE * F.sqrt(due + 1)


def _base_failed(at: str = "") -> Column:
    n = F.col(f"{at}n_words")
    return (n < 10) | (100 * F.col(f"{at}n_repeat_words") > 20 * n)


def _any_over(at: str = "", fence: str = "_fence") -> Column:
    over = F.lit(False)
    for r in RATES:
        over = over | _over(r, at=at, fence=fence)
    return over


def _stratum(column: str) -> Column:
    return F.coalesce(F.col(column), F.lit(""))


def _stats_of(text: str) -> Column:
    return F.pandas_udf(_stats, STATS)(utf8(text))


def _with_stats(docs: DataFrame, text: str, lang: str, source: str, keep: list[Column]) -> DataFrame:
    return docs.select(*keep, _stratum(lang).alias("_lang"), _stratum(source).alias("_source"), _stats_of(text).alias("_s")).select("*", "_s.*").drop("_s")


def score(docs: DataFrame, id: str = "doc_id", text: str = "text", lang: str = "lang", source: str = "source") -> DataFrame:
    """(id, the columns of ``STATS``, base_failed, kept): one row per row of ``docs``.

    Texts are read once: their statistics, a few integers each, are kept in the shared folder between the passes.
    """
    s = Scratch(docs.sparkSession, "quality")
    stats = s.save(_with_stats(docs, text, lang, source, [F.col(id)]), "stats")
    limits = s.save(fences(s.save(sketch(stats, ["_lang", "_source"]), "sketch"), ["_lang", "_source"]), "fences")
    judged = stats.join(limits, ["_lang", "_source"], "left").withColumn("base_failed", _base_failed())
    return judged.withColumn("kept", ~F.col("base_failed") & ~_any_over()).drop("_lang", "_source", "_fence")


def keep(docs: DataFrame, text: str = "text", lang: str = "lang", source: str = "source") -> DataFrame:
    """The rows of ``docs`` that the rules keep, with the columns of ``docs``; texts never pass a shuffle, and the
    statistics are computed in both passes rather than kept by rows that nothing identifies."""
    s = Scratch(docs.sparkSession, "quality")
    limits = s.save(fences(s.save(sketch(_with_stats(docs, text, lang, source, []), ["_lang", "_source"]), "sketch"), ["_lang", "_source"]), "fences")
    own = fresh(docs, "_lang", "_source", "_fence", "_s")
    seen = docs.withColumns({own[0]: _stratum(lang), own[1]: _stratum(source)}).join(limits.toDF(*own[:3]), own[:2], "left").withColumn(own[3], _stats_of(text))
    good = ~_base_failed(f"{own[3]}.") & ~_any_over(f"{own[3]}.", own[2])
    return seen.filter(good).select(*(F.col(f"`{c}`") for c in docs.columns))


def decisions(docs: DataFrame, text: str = "text", lang: str = "lang", source: str = "source") -> DataFrame:
    """(rate, strata, by_sketch, rejected, rejected_by_sketch, rejected_fixed, changed): strata, those whose sketch sets
    the fence; texts that the rate rejects though the base rules pass them, in all, in such strata, and under the
    ``FIXED`` cutoff; texts that the fence and the cutoff judge differently."""
    s = Scratch(docs.sparkSession, "quality")
    keys = ["_lang", "_source"]
    stats = s.save(_with_stats(docs, text, lang, source, []), "stats")
    judged = stats.join(fences(s.save(sketch(stats, keys), "sketch"), keys), keys, "left").withColumn("base_failed", _base_failed())
    passed = ~F.col("base_failed")
    each = F.explode(F.array(*(F.struct(F.lit(r).alias("rate"), (F.col(f"_fence.{r}") > NOISE[r]).alias("own"), (_over(r) & passed).alias("over"), (_over(r, True) & passed).alias("fixed")) for r in RATES))).alias("m")
    per = judged.select(*keys, each).groupBy("m.rate", *keys)
    per = per.agg(F.max("m.own").cast("long").alias("own"), F.count_if("m.over").alias("n"), F.count_if("m.fixed").alias("fixed"), F.count_if(F.col("m.over") != F.col("m.fixed")).alias("changed"))
    total = lambda c, name: F.sum(c).alias(name)
    return per.groupBy("rate").agg(F.count(F.lit(1)).alias("strata"), total("own", "by_sketch"), total("n", "rejected"), total(F.col("n") * F.col("own"), "rejected_by_sketch"), total("fixed", "rejected_fixed"), total("changed", "changed"))
