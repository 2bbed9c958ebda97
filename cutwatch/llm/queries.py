"""Registered queries of this subpackage and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cutwatch.llm import byte_bpe, line_dedup, near_dedup, packing, quality_model, quality_rules, sharding, token_counts, url_filters, vector_search


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.shard(_table(spark, sf_dir, "documents"))
    law = [F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")]
    return placed.select("doc_id", "size", "text_crc32", *law)


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return quality_rules.score(_table(spark, sf_dir, "documents")).select(*kept)


def op3_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(_table(spark, sf_dir, "documents"), width=2)


def op4_vector_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = _table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    asked = vectors.filter(F.col("vec_id") % 50 == 0).select(F.col("vec_id").alias("_id"))
    return vector_search.Index(vectors).search(asked, 5)


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(_table(spark, sf_dir, "documents"))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return line_dedup.dedup_lines(docs, removed="n_removed")


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.round_trip(_table(spark, sf_dir, "documents"))


def op8_quality_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    labels = _table(spark, sf_dir, "labels").filter(~quality_model.held_out())
    score = quality_model.scores(docs, quality_model.fit(docs, labels))
    out = docs.select("doc_id", quality_model.held_out().alias("held_out"), score.alias("score"))
    return out.withColumn("predicted", (F.col("score") >= 0.3).cast("int"))


def op9_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = _table(spark, sf_dir, "pages").select("page_id", "url")
    labels = _table(spark, sf_dir, "labels").select(F.col("doc_id").alias("page_id"), ((F.col("toxic") == 1) | (F.col("quality") == 0)).alias("bad"))
    return url_filters.judge(pages, url_filters.mine(pages.join(labels, "page_id"))).select("page_id", "host", "path", "rule", "verdict")


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), with_ids=False)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_sharding": op1_sharding,
    "op2_quality_rules": op2_quality_rules,
    "op3_near_dedup": op3_near_dedup,
    "op4_vector_search": op4_vector_search,
    "op5_token_counts": op5_token_counts,
    "op6_line_dedup": op6_line_dedup,
    "op7_byte_bpe": op7_byte_bpe,
    "op8_quality_model": op8_quality_model,
    "op9_url_filters": op9_url_filters,
    "op10_packing": op10_packing,
}

_BLANK = r"[ \t\n\x0b\f\r]"

_WORD = r"[^\x20\x09-\x0D]"
_NOISE = ", ".join(f"('{r}', {v}.0)" for r, v in quality_rules.NOISE.items())
_RATES = " union all ".join(f"select rid, l, s, '{r}' as rate, floor({part} * 1000 / greatest({whole}, 1)) as v, {part} / {quality_rules.UNIT.get(r, 1)} as part, {whole} / {quality_rules.UNIT.get(r, 1)} as whole from st" for r, (part, whole) in quality_rules.RATES.items())

ORACLES: dict[str, str] = {
    "op2_quality_rules": rf"""
with d as (
  select row_number() over () as rid, doc_id, coalesce(text, '') as t, coalesce(lang, '') as l, coalesce(source, '') as s from documents
), w as (
  select *, regexp_extract_all(t, '{_WORD}+') as ws, [x for x in string_split(t, chr(10)) if regexp_matches(x, '{_WORD}')] as ls from d
), starts as (
  select rid, i, count(*) over (partition by rid, key) as times from
    (select rid, i, list_slice(ws, i, i + 4) as key from (select rid, ws, unnest(range(1, len(ws) - 3)) as i from w where len(ws) > 4))
), repeated as (
  select rid, sum(least(5, gap)) as n from (select rid, i - lag(i, 1, -5) over (partition by rid order by i) as gap from starts where times > 1) group by rid
), st as (
  select w.rid, doc_id, l, s, len(ws) as n_words, length(array_to_string(ws, '')) as word_chars, length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) as n_symbols,
    len(ls) - len(list_distinct(ls)) as n_dup_lines, coalesce(n, 0) as n_repeat_words, len(ls) as n_lines,
    len([i for i in range(1, len(ws)) if ws[i] = ws[i + 1]]) as n_echo_words, length(t) - length(regexp_replace(t, '[A-Z]', '', 'g')) as n_capitals
  from w left join repeated r on r.rid = w.rid
), rates as ({_RATES}),
leaf as (select l, s, rate, case when v <= 0 then -1 else ceil(ln(v) / ln({quality_rules.GAMMA}::double)) end as bucket, count(*) as n from rates group by all),
merged as (select 2 as lvl, * from leaf union all select 1, l, '', rate, bucket, sum(n) from leaf group by all union all select 0, '', '', rate, bucket, sum(n) from leaf group by all),
ranked as (
  select *, sum(n) over (partition by lvl, l, s, rate order by bucket) as upto, sum(n) over (partition by lvl, l, s, rate) as total,
    case when bucket < 0 then 0.0 else pow({quality_rules.GAMMA}::double, bucket) end as x from merged
), quantiles as (
  select lvl, l, s, rate, min(case when upto >= 0.5::double * total then x end) as q50, min(case when upto >= {quality_rules.UPPER}::double * total then x end) as qup, max(total) as total from ranked group by all
), fences as (
  select lvl, l, s, q.rate, greatest(q50 + {quality_rules.WIDE} * (qup - q50), noise) as fence from quantiles q
  join (values {_NOISE}) f(rate, noise) on f.rate = q.rate where lvl = 0 or total >= {quality_rules.MIN_TEXTS}
), dues as (
  select r.rid, r.part, coalesce(a.fence, b.fence, c.fence)::double * r.whole / 1000 as due from rates r
  left join fences a on a.lvl = 2 and a.l = r.l and a.s = r.s and a.rate = r.rate
  left join fences b on b.lvl = 1 and b.l = r.l and b.rate = r.rate
  left join fences c on c.lvl = 0 and c.rate = r.rate
), over as (
  select rid, bool_or(part > due + {quality_rules.CHANCE} * sqrt(due + 1)) as bad from dues group by rid
), base as (select *, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed from st)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, cast(n_repeat_words as bigint) as n_repeat_words, base_failed, not base_failed and not bad as kept
from base join over on base.rid = over.rid
""",
    "op4_vector_search": """
with v as (
  select vec_id, [cast(floor(256 * cast(x as double)) as bigint) for x in embedding] as v from embeddings
), scores as (
  select q.vec_id as query_id, c.vec_id, cast(list_sum([a * c.v[i] for a, i in q.v]) as bigint) as score
  from v q join v c on q.vec_id <> c.vec_id where q.vec_id % 50 = 0
), ranked as (
  select query_id, cast(row_number() over (partition by query_id order by score desc, vec_id) as integer) as rank, vec_id, score from scores
)
select query_id, rank, vec_id, score from ranked where rank <= 5
""",
    "op6_line_dedup": rf"""
with lines as (
  select doc_id, i, ls[i] as line, regexp_replace(ls[i], '^{_BLANK}+|{_BLANK}+$', '', 'g') as bare
  from (select doc_id, string_split(text, chr(10)) as ls, unnest(range(1, len(string_split(text, chr(10))) + 1)) as i from documents where text is not null)
), held as (
  select doc_id, i, lead(i, 2) over d as upto, bare as a, lead(bare) over d as b, lead(bare, 2) over d as c
  from lines where bare <> '' window d as (partition by doc_id order by i)
), numbered as (
  select doc_id, i, upto, row_number() over (partition by a, b, c order by doc_id, i) as nth from held where upto is not null
), gone as (
  select distinct l.doc_id, l.i from lines l join numbered n on l.doc_id = n.doc_id and l.i between n.i and n.upto where n.nth > 1
), left_over as (
  select l.doc_id, string_agg(l.line, chr(10) order by l.i) filter (where g.i is null) as text, count(g.i) as n
  from lines l left join gone g on l.doc_id = g.doc_id and l.i = g.i group by l.doc_id
)
select d.doc_id, case when d.text is null then null else coalesce(r.text, '') end as text, coalesce(r.n, 0) as n_removed
from documents d left join left_over r on d.doc_id = r.doc_id
""",
}
