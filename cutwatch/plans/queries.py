"""Registered queries: every method, variant, baseline, measure and workload on the given tables.

Each is a function of (spark, sf_dir); where SQL can say the same, the decorator carries the SQL.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch import sql
from cutwatch.functions import filters, hashing, measures
from cutwatch.operators import alerts, brute, exact, graph, scan, snapshot, triples, windows
from cutwatch.plans import sqltext as q
from cutwatch.plans import workloads
from cutwatch.sources import stores
from cutwatch.sources import tables as t
from cutwatch.sources.scratch import Scratch
from cutwatch.streaming import tracker

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
TW = ["topic", "window_end"]


def query(name: str, sql: str | None = None):
    def register(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return register


def r6(c: str | Column, name: str | None = None) -> Column:
    return F.round(F.col(c) if isinstance(c, str) else c, 6).alias(name or c)


def types(spark: SparkSession, d: str) -> DataFrame:
    return t.by_type(t.table(spark, d, "events"))


def hourly(spark: SparkSession, d: str) -> DataFrame:
    return windows.rank_members(windows.hop_members(types(spark, d)), TW)


def daily(spark: SparkSession, d: str, order: str = "arrival", degrees: DataFrame | None = None) -> DataFrame:
    return windows.rank_members(windows.members(types(spark, d), "tumbling"), TW, order, degrees)


def brands(spark: SparkSession, d: str) -> DataFrame:
    own = t.table(spark, d, "part").select(F.col("p_brand").alias("brand"), F.col("p_partkey").alias("user"), F.lit(None).cast("timestamp_ntz").alias("first_ts"))
    return windows.rank_members(own, ["brand"], "id")


# graphs and stores

for _name, _sql, _fn in (("g1_order_succession_edges", q.G1, t.order_succession), ("g2_reply_edges", q.G2, t.reply), ("g3_basket_edges", q.G3, t.basket), ("g4_trade_edges", q.G4, t.trade), ("g7_nation_trade_edges", q.G7, t.nation_trade)):
    query(_name, f"with {_sql} select src, dst from {_sql[:2]}")(_fn)

query("g5_knn_edges", """with e as (select vec_id, [cast(x as double) for x in embedding] as v from embeddings where embedding is not null),
n as (select *, sqrt(list_dot_product(v, v)) as norm from e),
s as (select a.vec_id as src, b.vec_id as dst, round(list_dot_product(a.v, b.v) / (a.norm * b.norm), 9) as sim from n a join n b on a.vec_id <> b.vec_id)
select src, dst from (select src, dst, row_number() over (partition by src order by sim desc, dst) as nth from s) where nth <= 8""")(t.knn)


@query("g6_link_edges", """with named as (select distinct url as src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as dst from pages),
ids as (select name, row_number() over (order by name) - 1 as id from (select src as name from named union select dst from named))
select distinct a.id as src, b.id as dst from named n join ids a on a.name = n.src join ids b on b.name = n.dst""")
def g6(spark, d):
    return t.links(spark, d)


@query("s5_degrees", f"with {q.G1} select v, cast(sum(o) as bigint) as out_deg, cast(sum(i) as bigint) as in_deg from (select src as v, 1 as o, 0 as i from g1 union all select dst, 0, 1 from g1) group by v")
def s5(spark, d):
    return graph.degrees(t.order_succession(spark, d))


@query("s6_scc_vertices", f"""with recursive {q.G1}, e as (select src, dst from g1 where src <> dst),
deg as (select v, sum(o) as o, sum(i) as i from (select src as v, 1 as o, 0 as i from e union all select dst, 0, 1 from e) group by v),
pv as (select v from deg order by o * i desc, v limit 1),
fwd as (select v from pv union select e.dst from fwd join e on e.src = fwd.v),
bwd as (select v from pv union select e.src from bwd join e on e.dst = bwd.v)
select v from fwd intersect select v from bwd""")
def s6(spark, d):
    return graph.largest_scc(t.order_succession(spark, d))


@query("s7_merge_crawls", "select event_id, ts, user_id as \"user\" from events")
def s7(spark, d):
    act = t.activations(spark, d)
    early, late = act.filter("ts < timestamp'2024-01-20'"), act.filter("ts >= timestamp'2024-01-10'")
    return t.merge_crawls(early, late).select("event_id", F.col("ts").cast("timestamp_ntz").alias("ts"), "user")


@query("s8_vertex_dictionary", "select url as name, row_number() over (order by url) - 1 as id from (select distinct url from pages where url is not null)")
def s8(spark, d):
    return t.vertex_dictionary(t.table(spark, d, "pages").select(F.col("url").alias("name")))


@query("f1_slots", f"select c_custkey, slot from (select c_custkey, unnest({hashing.slots_sql('c_custkey', 256)}) as slot from customer)")
def f1(spark, d):
    return t.table(spark, d, "customer").select("c_custkey", F.explode(hashing.slots("c_custkey", 256)).alias("slot"))


@query("f1_slots_40k_seed7", f"select c_custkey, slot from (select c_custkey, unnest({hashing.slots_sql('c_custkey', 40000, seed=7)}) as slot from customer)")
def f1b(spark, d):
    return t.table(spark, d, "customer").select("c_custkey", F.explode(hashing.slots("c_custkey", 40000, seed=7)).alias("slot"))


_OUT_FILTERS = f"f as (select src as v, list_sort(list_distinct(list(s))) as f from (select src, unnest({hashing.slots_sql('dst', 256)}) as s from g1) group by src)"


def _out_filters(spark, d, encoding="sparse"):
    return filters.build(t.order_succession(spark, d), ["src"], "dst", 256, encoding=encoding).withColumnRenamed("src", "v")


@query("f2_filter_bits", f"with {q.G1}, {_OUT_FILTERS} select v, len(f) as n_bits, list_sum(f) as sum_bits from f")
def f2(spark, d):
    return _out_filters(spark, d).select("v", F.size("f").alias("n_bits"), F.aggregate("f", F.lit(0).cast("long"), lambda a, x: a + x).alias("sum_bits"))


@query("f2_dense_popcount", f"with {q.G1}, {_OUT_FILTERS} select v, len(f) as n_bits from f")
def f2b(spark, d):
    return _out_filters(spark, d, "dense").select("v", filters.popcount(F.col("f")).alias("n_bits"))


@query("f3_members", f"""with {q.G1}, {_OUT_FILTERS}
select v, count(*) as n_positive from f, (select c_custkey, {hashing.slots_sql('c_custkey', 256)} as s from customer) c where list_has_all(f.f, c.s) group by v""")
def f3(spark, d):
    bits = snapshot.long_store(t.order_succession(spark, d), 256).filter("dir = 'out'")
    return scan.positives(bits, t.table(spark, d, "customer").select(F.col("c_custkey").alias("v")), 256).select(F.col("u").alias("v"), "n_positive")


@query("f4_f7_set_estimates", f"""with {q.G1}, {_OUT_FILTERS},
p as (select a.v as a, b.v as b, len(a.f) as x, len(b.f) as y, len(list_intersect(a.f, b.f)) as bo from f a join g1 e on e.src = a.v join f b on b.v = e.dst)
select a, b, bo as n_and, x + y - bo as n_or, round(-(256 / 3.0) * ln(1 - x / 256.0), 6) as size_log, round(x / 3.0, 6) as size_linear,
round(-(256 / 3.0) * ln(1 - bo / 256.0), 6) as overlap_log,
round(-(256 / 3.0) * ln(1 - x / 256.0) - (256 / 3.0) * ln(1 - y / 256.0) + (256 / 3.0) * ln(1 - (x + y - bo) / 256.0), 6) as overlap_inclusion from p""")
def f4(spark, d):
    f = _out_filters(spark, d)
    p = t.order_succession(spark, d).join(f.toDF("src", "fa"), "src").join(f.toDF("dst", "fb"), "dst")
    a, b = F.col("fa"), F.col("fb")
    return p.select(
        F.col("src").alias("a"), F.col("dst").alias("b"), F.size(filters.intersect(a, b)).alias("n_and"), F.size(filters.union(a, b)).alias("n_or"),
        r6(filters.size_estimate(a, 256), "size_log"), r6(filters.size_estimate(a, 256, method="fill_linear"), "size_linear"),
        r6(filters.overlap_estimate(a, b, 256), "overlap_log"), r6(filters.overlap_estimate(a, b, 256, mode="inclusion"), "overlap_inclusion"),
    )


@query("f8_fp_rates", f"""with {q.DAILY}, a as (select distinct cast(n as integer) as l from (select count(*) as n from dm group by topic, window_end)), u as (select count(distinct user_id) as n from events)
select l, m, round(pow(1 - pow(1 - 1.0 / m, 3 * l), 3), 9) as fp, round((u.n - l) * pow(1 - pow(1 - 1.0 / m, 3 * l), 3), 6) as expected
from a, u, (values (256), (1024), (10000), (20000), (30000), (40000)) b(m)""")
def f8(spark, d):
    """Rates for sets as large as a day's members of a type, among all users with an event."""
    ms = (256, 1024, 10000, 20000, 30000, 40000)
    ls = windows.members(types(spark, d), "tumbling").groupBy(*TW).agg(F.count(F.lit(1)).cast("int").alias("l")).select("l").distinct()
    n = t.table(spark, d, "events").agg(F.countDistinct("user_id").alias("n"))
    each = F.explode(F.array(*(F.struct(F.lit(m).alias("m"), F.round(measures.fp_rate(F.col("l"), m), 9).alias("fp"), r6(measures.expected_false_positives(F.col("n"), F.col("l"), m), "expected")) for m in ms))).alias("x")
    return ls.crossJoin(F.broadcast(n)).select("l", each).select("l", "x.*")


_COUNT_MAPS = "c as (select v, dir, slot, least(count(*), 3) as cnt from (select src as v, 'out' as dir, unnest({s}) as slot from g1 union all select dst, 'in', unnest({s}) from g1) group by all)".format(s=hashing.slots_sql("((src + dst) * (src + dst + 1) // 2 + dst)", 256))


@query("f10_counting_algebra", f"""with {q.G1}, {_COUNT_MAPS}, b as (select coalesce(i.v, o.v) as v, coalesce(i.slot, o.slot) as slot, coalesce(i.cnt, 0) as x, coalesce(o.cnt, 0) as y
from (select * from c where dir = 'in') i full join (select * from c where dir = 'out') o on i.v = o.v and i.slot = o.slot)
select v, cast(sum(least(x + y, 3)) as bigint) as added, cast(sum(greatest(x - y, 0)) as bigint) as subtracted, cast(sum(case when x >= 3 then x else greatest(x - y, 0) end) as bigint) as sticky, cast(sum(least(x, y)) as bigint) as common from b group by v""")
def f10(spark, d):
    s = stores.build_edge_store(t.order_succession(spark, d), 256)
    a, b = F.col("in_cf"), F.col("out_cf")
    total = lambda f: F.aggregate(F.map_values(f), F.lit(0).cast("long"), lambda n, c: n + c)
    return s.select("v", total(filters.cf_add(a, b)).alias("added"), total(filters.cf_sub(a, b)).alias("subtracted"), total(filters.cf_sub(a, b, on_saturate="sticky")).alias("sticky"), total(filters.cf_min(a, b)).alias("common"))


@query("f12_pair_ids", f"with {q.G1} select src, dst, (src + dst) * (src + dst + 1) // 2 + dst as pair, src as a, dst as b from g1")
def f12(spark, d):
    e = t.order_succession(spark, d).withColumn("pair", hashing.pair_id("src", "dst"))
    return e.select("src", "dst", "pair", hashing.unpair_id("pair").alias("u")).select("src", "dst", "pair", "u.a", "u.b")


@query("f13_packed_round_trip", f"with {q.G1}, {_OUT_FILTERS} select v, len(f) as n_bits, 32 as n_bytes, true as same from f")
def f13(spark, d):
    f = _out_filters(spark, d).withColumn("p", filters.pack(F.col("f"), 256))
    return f.select("v", F.size("f").alias("n_bits"), F.octet_length("p").alias("n_bytes"), (filters.unpack(F.col("p"), 256) == F.col("f")).alias("same"))


@query("f14_encodings", f"with {q.G1} select enc, count(*) as n from (select case when 12 * count(*) < 32 then 'sparse' else 'dense' end as enc from g1 group by src) group by enc")
def f14(spark, d):
    deg = t.order_succession(spark, d).groupBy("src").agg(F.count(F.lit(1)).alias("d"))
    return deg.groupBy(filters.choose_encoding(F.col("d"), 256).alias("enc")).agg(F.count(F.lit(1)).alias("n"))


_LONG = f"""store as (select distinct v, dir, slot from (select src as v, 'out' as dir, unnest({hashing.slots_sql('dst', 1024)}) as slot from g1 union all select dst, 'in', unnest({hashing.slots_sql('src', 1024)}) from g1))"""


@query("s1_store_bits", f"with {q.G1}, {_LONG} select v, count(case when dir = 'in' then 1 end) as n_in, count(case when dir = 'out' then 1 end) as n_out from store group by v")
def s1(spark, d):
    return stores.build_vertex_store(t.order_succession(spark, d), 1024).select("v", F.size("in_f").cast("long").alias("n_in"), F.size("out_f").cast("long").alias("n_out"))


@query("s2_edge_store_counters", f"with {q.G1}, {_COUNT_MAPS} select v, dir, slot, cast(cnt as integer) as cnt from c")
def s2(spark, d):
    return stores.edge_counters(t.order_succession(spark, d), 256)


@query("s4_store_long_customer", f"with {q.G1}, {_LONG} select v, dir, slot from store")
def s4(spark, d):
    return stores.explode_store(t.order_succession(spark, d), 1024)


_STORED = """st_{g} as (select distinct v, dir, slot from (select src as v, 'out' as dir, unnest({o}) as slot from {g} union all select dst, 'in', unnest({i}) from {g})),
dg_{g} as (select v, cast(sum(o) as bigint) as out_deg, cast(sum(i) as bigint) as in_deg from (select src as v, 1 as o, 0 as i from {g} union all select dst, 0, 1 from {g}) group by v)"""
_stored = lambda g: _STORED.format(g=g, o=hashing.slots_sql("dst", 1024), i=hashing.slots_sql("src", 1024))
_stored_rows = lambda g, name: f"select '{name}' as graph, d.v, in_deg, out_deg, count(case when dir = 'in' then 1 end) as n_in, count(case when dir = 'out' then 1 end) as n_out from dg_{g} d join st_{g} s on s.v = d.v group by all"


def _kept_store(spark, store: DataFrame, **expected) -> DataFrame:
    """A store that went to disk and came back, its shape checked."""
    path = f"{Scratch(spark, 'store').root}/store"
    stores.write(store, path)
    return stores.read(spark, path, **expected) if expected else spark.read.parquet(path)


@query("w0_preprocess", f"with {q.G1}, {q.G3}, {_stored('g1')}, {_stored('g3')} {_stored_rows('g1', 'orders')} union all {_stored_rows('g3', 'baskets')}")
def w0(spark, d):
    """Vertex stores of both graphs, written once and read back."""
    out = None
    for name, e in (("orders", t.order_succession(spark, d)), ("baskets", t.basket(spark, d))):
        s = _kept_store(spark, stores.build_vertex_store(e, 1024), m=1024, n_hashes=3, seed=42, family="affine")
        one = s.select(F.lit(name).alias("graph"), "v", "in_deg", "out_deg", F.size("in_f").cast("long").alias("n_in"), F.size("out_f").cast("long").alias("n_out"))
        out = one if out is None else out.union(one)
    return out


# exact values and the rank filter

@query("m1_phi_topic_hour", f"with {q.G1}, {q.HOURLY} {q.exact('g1', 'hr', TW)}")
def m1(spark, d):
    return exact.hourly(t.order_succession(spark, d), types(spark, d)).select(*TW, "n_members", r6("phi_exact"))


@query("m1_phi_by_brand", f"with {q.G3}, {q.BRAND} {q.exact('g3', 'br', ['brand'])}")
def m1b(spark, d):
    return exact.conductance(t.basket(spark, d), brands(spark, d), ["brand"]).select("brand", "n_members", r6("phi_exact"))


@query("b6_phi_hash_set", f"with {q.G2}, {q.DAILY} {q.exact('g2', 'dr', TW)}")
def b6(spark, d):
    return exact.conductance(t.reply(spark, d), daily(spark, d), TW, hint="broadcast").select(*TW, "n_members", r6("phi_exact"))


@query("b7_phi_ordered_set", f"with {q.G2}, {q.DAILY} {q.exact('g2', 'dr', TW)}")
def b7(spark, d):
    return exact.conductance(t.reply(spark, d), daily(spark, d), TW, hint="merge").select(*TW, "n_members", r6("phi_exact"))


@query("b2_exact_daily", f"with {q.G1}, {q.DAILY} {q.exact('g1', 'dr', TW)}")
def b2(spark, d):
    return exact.conductance(t.order_succession(spark, d), daily(spark, d), TW).select(*TW, "n_members", r6("phi_exact"))


@query("b3_exact_hourly_reply_graph", f"with {q.G2}, {q.HOURLY} {q.exact('g2', 'hr', TW)}")
def b3(spark, d):
    return exact.hourly(t.reply(spark, d), types(spark, d)).select(*TW, "n_members", r6("phi_exact"))


def _hourly_query(name: str, m: int) -> None:
    @query(name, f"with {q.G1}, {q.HOURLY}, {q.adjacency('g1', 'hr', TW, m)}, {q.steps('g1', 'hr', TW)} {q.whole(TW)}")
    def run(spark, d):
        return snapshot.rank_filter_conductance(t.order_succession(spark, d), hourly(spark, d), TW, m, mode="scan").select(*TW, "n_members", r6("phi_exact"), r6("phi_est"))


_hourly_query("m2a_phi_est_topic_hour", 256)
_hourly_query("m2a_phi_est_10k", 10_000)
_hourly_query("m2a_phi_est_40k", 40_000)


def _mode_query(name: str, mode: str, m: int, ah: str) -> None:
    @query(name, f"with {q.G1}, {q.DAILY}, {ah}, {q.steps('g1', 'dr', TW)} {q.whole(TW)}")
    def run(spark, d):
        return snapshot.rank_filter_conductance(t.order_succession(spark, d), daily(spark, d), TW, m, mode=mode).select(*TW, "n_members", r6("phi_exact"), r6("phi_est"))


_EVERYONE = "ev as (select distinct v from (select src as v from g1 union all select dst from g1))"
_UNIVERSE = f"""{q.firsts('dr', TW, 256)}, {_EVERYONE}, {q.probes('g1', 'ev', 256)},
seen as (select p.topic, p.window_end, p.v, max(p.first) as rhat from (select f.topic, f.window_end, b.v, b.want, f.first from pb b join firsts f on f.slot = b.slot) p group by p.topic, p.window_end, p.v, p.want having count(*) = p.want),
ah as (select x.topic, x.window_end, x.r, cast(count(*) as double) as ahat from dr x join pr on pr.u = x.u join seen s on s.topic = x.topic and s.window_end = x.window_end and s.v = pr.v where s.rhat < x.r and pr.v <> x.u group by all)"""
_MEMBERS = f"""us as (select distinct u as v from dr), {q.probes('g1', 'us', 256)},
ah as (select x.topic, x.window_end, x.r, cast(count(*) as double) as ahat from dr x join pr on pr.u = x.u join dr y on y.u = pr.v and y.topic = x.topic and y.window_end = x.window_end where y.r < x.r group by all)"""
_mode_query("m2b_universe_est", "universe", 256, _UNIVERSE)
_mode_query("m2c_members_est", "members", 256, _MEMBERS)
_mode_query("m2d_fill_log_est", "fill_log", 256, q.fill("fill_log", "g1", "dr", TW, 256))
_mode_query("m2d_fill_linear_est", "fill_linear", 256, q.fill("fill_linear", "g1", "dr", TW, 256))
_mode_query("m2e_inclusion_est", "inclusion", 256, q.fill("inclusion", "g1", "dr", TW, 256))

def _store_query(name: str, mode: str, m: int, ah: str) -> None:
    @query(name, f"select topic, window_end, n_members, phi_est from (with {q.G1}, {q.DAILY}, {ah}, {q.steps('g1', 'dr', TW)} {q.whole(TW)})")
    def run(spark, d):
        """The estimate from a store read from disk: no edge table, no exact value."""
        s = _kept_store(spark, stores.build_vertex_store(t.order_succession(spark, d), m, loops=False), m=m, n_hashes=3, seed=42, family="affine")
        return snapshot.estimate(None, daily(spark, d), TW, m, mode=mode, store=s).select(*TW, "n_members", r6("phi_est"))


_store_query("m2c_members_from_store", "members", 256, _MEMBERS)
_store_query("m2d_fill_log_from_store", "fill_log", 256, q.fill("fill_log", "g1", "dr", TW, 256))
_store_query("m2e_inclusion_from_store", "inclusion", 256, q.fill("inclusion", "g1", "dr", TW, 256))

_DAY256 = f"{q.G1}, {q.DAILY}, {q.adjacency('g1', 'dr', TW, 256)}, {q.steps('g1', 'dr', TW)}, {q.series(TW)}"


def _day256(spark, d, **more):
    return snapshot.prefix_conductance(t.order_succession(spark, d), daily(spark, d), TW, 256, **more)


@query("m3_prefix_series", f"with {_DAY256} select topic, window_end, cast(r as integer) as rank, u as \"user\", round(phi, 6) as phi_exact, round(est, 6) as phi_est from se")
def m3(spark, d):
    return _day256(spark, d).select(*TW, "rank", "user", r6("phi_exact"), r6("phi_est"))


@query("m3_exact_prefix_series", f"with {q.G1}, {q.DAILY}, ah as (select topic, window_end, r, 0.0 as ahat from dr where false), {q.steps('g1', 'dr', TW)}, {q.series(TW)} select topic, window_end, cast(r as integer) as rank, u as \"user\", round(phi, 6) as phi_exact from se")
def m3b(spark, d):
    return exact.prefix_conductance(t.order_succession(spark, d), daily(spark, d), TW).select(*TW, "rank", "user", r6("phi_exact"))


@query("m4_step_errors", f"with {_DAY256} select topic, window_end, cast(r as integer) as rank, cast(d as bigint) as d, cast(a as bigint) as a, ahat, delta from se")
def m4(spark, d):
    return snapshot.step_errors(t.order_succession(spark, d), daily(spark, d), TW, 256).select(*TW, "rank", "d", "a", "ahat", "delta")


_AT_EVENT = """select e.topic, e.window_end, e.event_id, e.ts, round(s.phi, 6) as phi_exact{est} from (select event_type as topic, cast(date_trunc('day', ts) as timestamp) + interval 1 day as window_end, event_id, ts from events) e
join lateral (select max(x.r) as r from dr x where x.topic = e.topic and x.window_end = e.window_end and x.first_ts <= e.ts) k on true
join se s on s.topic = e.topic and s.window_end = e.window_end and s.r = k.r"""


@query("m5_per_event", f"with {_DAY256} {_AT_EVENT.format(est=', round(s.est, 6) as phi_est')}")
def m5(spark, d):
    return snapshot.per_event(t.order_succession(spark, d), types(spark, d), 256).select(*TW, "event_id", "ts", r6("phi_exact"), r6("phi_est"))


@query("b1_exact_per_event", f"with {_DAY256} {_AT_EVENT.format(est='')}")
def b1(spark, d):
    return exact.per_event(t.order_succession(spark, d), types(spark, d)).select(*TW, "event_id", "ts", r6("phi_exact"))


_SEEN = f"""{q.DAILY.replace("dr as (", "d0 as (")}, {q.firsts('d0', TW, 256).replace("firsts as (", "f0 as (", 1)},
k0 as (select x.topic, x.window_end, x.u, x.first_ts from (select *, unnest({hashing.slots_sql('u', 256)}) as slot from d0) x join f0 f on f.topic = x.topic and f.window_end = x.window_end and f.slot = x.slot group by x.topic, x.window_end, x.u, x.first_ts, x.r having max(f.first) >= x.r),
dr as (select *, row_number() over (partition by topic, window_end order by first_ts, u) as r from k0)"""


@query("m5_per_event_filter_seen", f"with {q.G1}, {_SEEN}, {q.adjacency('g1', 'dr', TW, 256)}, {q.steps('g1', 'dr', TW)}, {q.series(TW)} {_AT_EVENT.format(est=', round(s.est, 6) as phi_est')}")
def m5b(spark, d):
    return snapshot.per_event(t.order_succession(spark, d), types(spark, d), 256, seen="filter").select(*TW, "event_id", "ts", r6("phi_exact"), r6("phi_est"))


_ORDER_KEYS = {"arrival": "first_ts, u", "outdegree_desc": "coalesce(c, 0) desc, u", "outdegree_asc": "coalesce(c, 0), u", "id": "u"}


def _ranked_sql(keys: str) -> str:
    return f"dm as (select event_type as topic, cast(date_trunc('day', ts) as timestamp) + interval 1 day as window_end, user_id as u, min(ts) as first_ts from events group by all), od as (select src, count(*) as c from g1 group by src), dr as (select dm.*, row_number() over (partition by topic, window_end order by {keys}) as r from dm left join od on od.src = dm.u)"


def _order_query(name: str, order: str, keys: str) -> None:
    @query(name, f"with {q.G1}, {_ranked_sql(keys)}, {q.adjacency('g1', 'dr', TW, 256)}, {q.steps('g1', 'dr', TW)} {q.whole(TW)}")
    def run(spark, d):
        e = t.order_succession(spark, d)
        return snapshot.rank_filter_conductance(e, daily(spark, d, order, graph.degrees(e)), TW, 256).select(*TW, "n_members", r6("phi_exact"), r6("phi_est"))


_order_query("m6_order_outdegree", "outdegree_desc", "coalesce(c, 0) desc, u")
_order_query("m6_order_outdegree_asc", "outdegree_asc", "coalesce(c, 0), u")
_order_query("m6_order_id", "id", "u")

_SYM = "sy as (select src, dst from g1 union select dst, src from g1)"


@query("m7_undirected_phi", f"with {q.G1}, {_SYM}, {q.DAILY} {q.exact('sy', 'dr', TW)}")
def m7(spark, d):
    return exact.conductance(graph.symmetrise(t.order_succession(spark, d)), daily(spark, d), TW).select(*TW, "n_members", r6("phi_exact"))


@query("m8_self_loops", f"""with {q.G2}, gd as (select * from g2 where src <> dst), {q.DAILY},
k as (select dr.topic, dr.window_end, count(*) as nf, count(case when e.src = e.dst then 1 end) as loops, count(*) - count(y.u) as no from dr join g2 e on e.src = dr.u left join dr y on y.u = e.dst and y.topic = dr.topic and y.window_end = dr.window_end group by all)
select *, internal as est_internal, dropped as est_dropped, literal as est_literal from (select topic, window_end, round(no / nf, 6) as internal, round(case when nf > loops then no / (nf - loops) end, 6) as dropped, round((no + loops) / nf, 6) as literal from k)""")
def m8(spark, d):
    e, own = t.reply(spark, d), daily(spark, d)
    far = 1_000_000  # so long a filter that the estimate is exact here; the loops are what differs
    kinds = ("internal", "dropped", "literal")
    return snapshot.over_loops(e, own, TW, far).select(*TW, *(r6(f"phi_{k}", k) for k in kinds), *(r6(f"est_{k}") for k in kinds))


_TOY = "ny as (select n_nationkey as v from nation join region on r_regionkey = n_regionkey where r_name in ('AFRICA', 'EUROPE')), toy as (select src, dst from g7 where src in (select v from ny) and dst in (select v from ny) and src <> dst and (src + dst) % 3 > 0)"


@query("m9_graph_conductance", f"""with {q.G7}, {_TOY}, ids as (select v, row_number() over (order by v) - 1 as b from (select src as v from toy union select dst from toy)),
e as (select s.b as s, d.b as d from toy join ids s on s.v = src join ids d on d.v = dst),
p as (select mask, count(case when (mask >> d) & 1 = 0 then 1 end) / count(*) as phi from range(1, (1 << (select cast(count(*) as integer) from ids)) - 1) m(mask) join e on (mask >> s) & 1 = 1 group by mask)
select round(phi, 6) as phi, mask, cast(bit_count(mask) as integer) as n_vertices from p order by p.phi, mask limit 1""")
def m9(spark, d):
    """The smallest conductance of a toy: trade between nations of two regions, thinned to be uneven."""
    nation, region = t.table(spark, d, "nation"), t.table(spark, d, "region")
    some = nation.join(region.filter(F.col("r_name").isin("AFRICA", "EUROPE")), nation.n_regionkey == region.r_regionkey).select(F.col("n_nationkey").cast("long").alias("v"))
    toy = graph.restrict(t.nation_trade(spark, d), some).filter("src <> dst and (src + dst) % 3 > 0")
    return brute.graph_conductance(toy).select(r6("phi"), "mask", "n_vertices")


_TOY_WHOLE = "ny as (select n_nationkey as v from nation join region on r_regionkey = n_regionkey where r_name in ('AFRICA', 'EUROPE')), toy as (select src, dst from g7 where src in (select v from ny) and dst in (select v from ny) and src <> dst)"


@query("m9_graph_conductance_whole", f"""with {q.G7}, {_TOY_WHOLE}, ids as (select v, row_number() over (order by v) - 1 as b from (select src as v from toy union select dst from toy)),
e as (select s.b as s, d.b as d from toy join ids s on s.v = src join ids d on d.v = dst),
p as (select mask, count(case when (mask >> d) & 1 = 0 then 1 end) / count(*) as phi from range(1, (1 << (select cast(count(*) as integer) from ids)) - 1) m(mask) join e on (mask >> s) & 1 = 1 group by mask)
select round(phi, 6) as phi, mask, cast(bit_count(mask) as integer) as n_vertices from p order by p.phi, mask limit 1""")
def m9_whole(spark, d):
    """The smallest conductance of all trade between nations of two regions."""
    nation, region = t.table(spark, d, "nation"), t.table(spark, d, "region")
    some = nation.join(region.filter(F.col("r_name").isin("AFRICA", "EUROPE")), nation.n_regionkey == region.r_regionkey).select(F.col("n_nationkey").cast("long").alias("v"))
    return brute.graph_conductance(graph.restrict(t.nation_trade(spark, d), some).filter("src <> dst")).select(r6("phi"), "mask", "n_vertices")


@query("m11_induced_edges", f"with {q.G1}, {q.DAILY} select x.topic, x.window_end, e.src, e.dst from dr x join g1 e on e.src = x.u join dr y on y.u = e.dst and y.topic = x.topic and y.window_end = x.window_end")
def m11(spark, d):
    return graph.induced(t.order_succession(spark, d), daily(spark, d), TW)


@query("m14_activated_edges", f"""with {q.G2}, p as (select event_type as topic, cast(date_trunc('day', ts) as timestamp) + interval 1 day as window_end, user_id as u, ts from events), f as (select topic, window_end, u, min(ts) as since from p group by all)
select p.topic, p.window_end, e.src, e.dst, count(*) as n_activations, min(p.ts) as first_ts, max(p.ts) as last_ts from p join g2 e on e.src = p.u join f on f.topic = p.topic and f.window_end = p.window_end and f.u = e.dst where f.since <= p.ts group by all""")
def m14(spark, d):
    return windows.activated_edges(types(spark, d), t.reply(spark, d))


@query("m15_activation_kinds", "select 'k=' || cast(json_extract(props, '$.k') as varchar) as topic, count(*) as n from events where event_type in ('click', 'purchase') group by 1")
def m15(spark, d):
    return t.by_topic(t.activations(spark, d, ["click", "purchase"]), "k=").groupBy("topic").agg(F.count(F.lit(1)).alias("n"))


# windows

@query("d1_hop_members", f"with {q.HOURLY} select topic, window_end, u as \"user\", first_ts from hm")
def d1(spark, d):
    return windows.hop_members(types(spark, d))


_DELTAS = """h as (select distinct event_type as topic, user_id as u, date_trunc('hour', ts) as h from events),
alive as (select distinct topic, u, h + (k + 1) * interval 1 hour as w from h, range(24) t(k)),
ch as (select topic, w as window_end, u as "user", 1 as change from alive a where not exists (select 1 from alive b where b.topic = a.topic and b.u = a.u and b.w = a.w - interval 1 hour)
union all select topic, w + interval 1 hour, u, -1 from alive a where not exists (select 1 from alive b where b.topic = a.topic and b.u = a.u and b.w = a.w + interval 1 hour))"""


@query("d2_deltas", f"with {_DELTAS} select topic, window_end, \"user\", change from ch")
def d2(spark, d):
    return windows.deltas(types(spark, d))


@query("d3_sliding_exact", f"with {q.G1}, {q.HOURLY} {q.exact('g1', 'hr', TW)}")
def d3(spark, d):
    return exact.sliding(t.order_succession(spark, d), types(spark, d)).select(*TW, "n_members", r6("phi_exact"))


@query("d4_triple_direct_bits", f"""with {q.G1}, {q.DAILY},
p as (select coalesce(a.topic, b.topic) as topic, coalesce(a.window_end, b.window_end) as window_end, case when a.src is null then 'into' when b.src is null then 'outof' else 'inner' end as part, coalesce(a.src, b.src) as src, coalesce(a.dst, b.dst) as dst
from (select topic, window_end, src, dst from dr join g1 on src = u) a full join (select topic, window_end, src, dst from dr join g1 on dst = u) b on a.topic = b.topic and a.window_end = b.window_end and a.src = b.src and a.dst = b.dst)
select topic, window_end, part, slot, cast(least(count(*), 3) as integer) as cnt from (select topic, window_end, part, unnest({hashing.slots_sql('((src + dst) * (src + dst + 1) // 2 + dst)', 1024)}) as slot from p) group by topic, window_end, part, slot""")
def d4(spark, d):
    return triples.direct(t.order_succession(spark, d), daily(spark, d), TW, 1024)


@query("d7_triple_slide", f"with recursive {q.G1}, {q.slide('g1', q.BY_TYPE, 40_000)} {q.slid()}")
def d7(spark, d):
    return triples.replay(t.order_succession(spark, d), types(spark, d), 40_000).select(*TW, "n_members", r6("phi_est"))


@query("d7_triple_slide_from_store", ORACLES["d7_triple_slide"])
def d7s(spark, d):
    """The window fold fed by an edge store read from disk instead of edges."""
    kept = _kept_store(spark, stores.vertex_parts(t.order_succession(spark, d), 40_000))
    return triples.replay(None, types(spark, d), 40_000, store=kept).select(*TW, "n_members", r6("phi_est"))


@query("d9_triple_slide_8bit_sticky", f"with recursive {q.G1}, {q.slide('g1', q.BY_TYPE, 1024, bits=8, sticky=True)} {q.slid()}")
def d9(spark, d):
    return triples.replay(t.order_succession(spark, d), types(spark, d), 1024, counter_bits=8, on_saturate="sticky").select(*TW, "n_members", r6("phi_est"))


@query("d8_triple_slide_fill_count", f"with recursive {q.G1}, {q.slide('g1', q.BY_TYPE, 4096, method='fill')} {q.slid()}")
def d8(spark, d):
    return triples.replay(t.order_succession(spark, d), types(spark, d), 4096, method="fill").select(*TW, "n_members", r6("phi_est"))


@query("d10_triple_slide_refreshed", f"with recursive {q.G1}, {q.slide('g1', q.BY_TYPE, 1024, refresh=24)} {q.slid()}")
def d10(spark, d):
    return triples.replay(t.order_succession(spark, d), types(spark, d), 1024, refresh_every=24).select(*TW, "n_members", r6("phi_est"))


@query("d11_tumbling", f"with {q.DAILY} select topic, window_end, u as \"user\", first_ts from dm")
def d11(spark, d):
    return windows.members(types(spark, d), "tumbling")


@query("d11_session", """with s as (select event_type as topic, user_id as u, ts, case when ts - lag(ts) over w < interval 6 hour then 0 else 1 end as fresh from events window w as (partition by event_type, user_id order by ts)),
n as (select *, sum(fresh) over (partition by topic, u order by ts) as no from s)
select topic, max(ts) + interval 6 hour as window_end, u as "user", min(ts) as first_ts from n group by topic, u, no""")
def d11s(spark, d):
    return windows.members(types(spark, d), "session")


# theory

@query("p1_one_sided", f"with {_DAY256} select count(*) as steps, cast(count(case when round(est - phi, 9) > 0 then 1 end) as bigint) as violations, round(max(greatest(round(est - phi, 9), 0.0)), 6) as max_excess from se where phi is not null")
def p1(spark, d):
    return measures.one_sided(_day256(spark, d)).select("steps", "violations", r6("max_excess"))


_DEGS = "dg as (select v, sum(o) as o, sum(i) as i from (select src as v, 1 as o, 0 as i from g1 union all select dst, 0, 1 from g1) group by v)"


@query("p2_lower_bound", f"""with {q.G1}, {q.DAILY}, {q.adjacency('g1', 'dr', TW, 256)}, {q.steps('g1', 'dr', TW)}, {_DEGS},
s as (select topic, window_end, count(*) as n, sum(d - lp - a) / sum(d) as phi, sum(d - lp - ahat) / sum(d) as est from st group by all having sum(d) > 0),
fx as (select topic, window_end, case when sum(coalesce(o, 0)) > 0 then sum(coalesce(i, 0)) / sum(coalesce(o, 0)) end as flux from dr left join dg on dg.v = dr.u group by all)
select topic, window_end, round(phi, 6) as phi_exact, round(est, 6) as phi_est, round((1 - pow(1 - pow(1 - 1.0 / 256, 3 * (n - 1)), 3) * (1 + flux)) * phi, 6) as bound from s join fx using (topic, window_end)""")
def p2(spark, d):
    e, own = t.order_succession(spark, d), daily(spark, d)
    whole = snapshot.rank_filter_conductance(e, own, TW, 256).filter("phi_exact is not null")
    return measures.lower_bound(whole, measures.flux(own, graph.degrees(e), TW), TW, 256).select(*TW, r6("phi_exact"), r6("phi_est"), r6("bound"))


@query("p3_flux", f"with {q.G1}, {q.DAILY}, {_DEGS} select topic, window_end, round(case when sum(coalesce(o, 0)) > 0 then sum(coalesce(i, 0)) / sum(coalesce(o, 0)) end, 6) as flux from dr left join dg on dg.v = dr.u group by all")
def p3(spark, d):
    return measures.flux(daily(spark, d), graph.degrees(t.order_succession(spark, d)), TW).select(*TW, r6("flux"))


_BEFORE = "over (partition by topic, window_end order by r rows between unbounded preceding and 1 preceding)"
_TREND = f"""tr as (select *, d * coalesce(sum(delta) {_BEFORE}, 0) as lhs, coalesce(sum(d) {_BEFORE}, 0) * delta as rhs, round(phi - lag(phi) over w, 12) as x, round(est - lag(est) over w, 12) as e from se window w as (partition by topic, window_end order by r)),
tg as (select topic, window_end, r, case when x < 0 then 'fall' else 'rise' end as direction, case when lhs = rhs then 'tie' when (lhs < rhs) = (x < 0) then 'strict' else 'none' end as cover, sign(x) = sign(e) as holds from tr where x <> 0 and e is not null)"""


@query("p4_trend", f"with {_DAY256}, {_TREND} select direction, cover, holds, count(*) as n from tg group by all")
def p4(spark, d):
    return measures.trend_guarantee(_day256(spark, d), TW).groupBy("direction", "cover", "holds").agg(F.count(F.lit(1)).alias("n"))


@query("p5_lemma", f"""with {_DAY256}, b as (select *, coalesce(sum(d) {_BEFORE}, 0) as d0, coalesce(sum(delta) {_BEFORE}, 0) as e0 from se)
select smaller, predicted, count(*) as n from (select round(e0 * (d0 + d) - (e0 + delta) * d0, 6) < 0 as smaller, round(d * e0 - delta * d0, 6) < 0 as predicted from b where d0 > 0) group by all""")
def p5(spark, d):
    return measures.increment_lemma(_day256(spark, d), TW).groupBy("smaller", "predicted").agg(F.count(F.lit(1)).alias("n"))


@query("p6_identity", f"with {_DAY256} select topic, window_end, cast(r as integer) as rank, round(phi - est, 6) as gap, round(case when nf > 0 then sum(delta) over (partition by topic, window_end order by r rows unbounded preceding) / nf end, 6) as identity from se")
def p6(spark, d):
    return measures.error_identity(_day256(spark, d), TW).select(*TW, "rank", r6("gap"), r6("identity"))


@query("p7_ratios", f"""with {_DAY256}, b as (select *, coalesce(sum(d) {_BEFORE}, 0) as d0, coalesce(sum(delta) {_BEFORE}, 0) as e0 from se)
select topic, window_end, cast(r as integer) as rank, round(case when d0 <> 0 then d / d0 end, 6) as degree_ratio, round(case when e0 <> 0 then delta / e0 end, 6) as error_ratio from b""")
def p7(spark, d):
    return measures.ratios(_day256(spark, d), TW).select(*TW, "rank", r6("degree_ratio"), r6("error_ratio"))


_PATHOLOGY = "count(*) as n_steps, count(case when cover = 'tie' then 1 end) as n_ties, count(case when cover = 'none' then 1 end) as n_pathological from tg"


@query("p8_pathology", f"with {_DAY256}, {_TREND} select topic, {_PATHOLOGY} group by topic")
def p8(spark, d):
    return measures.pathology(_day256(spark, d), TW, ["topic"])


@query("p8_pathology_orders", "\nunion all\n".join(f"select '{order}' as \"order\", * from (with {q.G1}, {_ranked_sql(keys)}, {q.adjacency('g1', 'dr', TW, 256)}, {q.steps('g1', 'dr', TW)}, {q.series(TW)}, {_TREND} select topic, {_PATHOLOGY} group by topic)" for order, keys in _ORDER_KEYS.items()))
def p8o(spark, d):
    """Steps without a certain trend, by the order in which a day's members are scanned."""
    e, own, out = t.order_succession(spark, d), ["order", *TW], None
    degrees = Scratch(spark, "orders").save(graph.degrees(e), "degrees")
    for order in _ORDER_KEYS:
        one = daily(spark, d, order, degrees).select(F.lit(order).alias("order"), *TW, "user", "rank")
        out = one if out is None else out.union(one)
    return measures.pathology(snapshot.prefix_conductance(e, out, own, 256), own, ["order", "topic"])


@query("p9_escape", f"with {q.G1}, {q.DAILY} {q.exact('g1', 'dr', TW)}".replace("n.n_members, ", "").replace("as phi_exact", "as escape") + " where o.nf > 0")
def p9(spark, d):
    return measures.escape_probability(t.order_succession(spark, d), daily(spark, d), TW).select(*TW, r6("escape"))


# measures

_HOUR256 = f"{q.G1}, {q.HOURLY}, {q.adjacency('g1', 'hr', TW, 256)}, {q.steps('g1', 'hr', TW)}, wh as (select topic, window_end, count(*) as n_members, sum(d - lp - a) / sum(d) as phi, sum(d - lp - ahat) / sum(d) as est from st group by all having sum(d) > 0)"


def _hour256(spark, d):
    return snapshot.hourly_sizes(t.order_succession(spark, d), windows.hours_of_spans(types(spark, d)), (256,)).filter("phi_exact is not null")


_BUCKET = "floor(round(phi * 100, 9)) / 100"


@query("a1_relative_error", f"with {_HOUR256} select topic, window_end, round(case when phi <> 0 then abs(est - phi) / phi end, 6) as rel_err from wh")
def a1(spark, d):
    return _hour256(spark, d).select(*TW, r6(measures.relative_error(F.col("phi_exact"), F.col("phi_est")), "rel_err"))


@query("a2_error_by_bucket", f"with {_HOUR256} select {_BUCKET} as bucket, count(*) as n, round(avg(abs(est - phi) / phi), 6) as avg_rel_err from wh where phi <> 0 group by 1")
def a2(spark, d):
    return measures.error_by_bucket(_hour256(spark, d)).select("bucket", "n", r6("avg_rel_err"))


@query("a3_trend_agreement", f"""with {_HOUR256}, s as (select topic, sign(round(phi - lag(phi) over w, 9)) as s, sign(round(est - lag(est) over w, 9)) as e from wh window w as (partition by topic order by window_end))
select topic, count(case when s <> 0 then 1 end) as n_pairs, count(case when s <> 0 and s = e then 1 end) as n_agree, count(case when s = 0 then 1 end) as n_ties from s where s is not null and e is not null group by topic""")
def a3(spark, d):
    return measures.trend_agreement(_hour256(spark, d))


@query("a8_bytes", f"with {q.DAILY}, n as (select count(*) as n from (select distinct topic, window_end from dm)) select m, n as sets, cast(n * ((m + 7) // 8) as bigint) as filter_bytes, cast(n * ((2 * m + 7) // 8) as bigint) as counting_bytes, cast(n * 3 * ((2 * m + 7) // 8) as bigint) as triple_bytes from n, (values (10000), (20000), (30000), (40000), (50000), (60000)) a(m)")
def a8(spark, d):
    """Bytes of the filters of every day's members of every type, by filter size."""
    n = windows.members(types(spark, d), "tumbling").select(*TW).distinct().agg(F.count(F.lit(1)).alias("sets"))
    of = lambda size, name: (F.col("sets") * size).cast("long").alias(name)
    each = F.explode(F.array(*(F.struct(F.lit(m).alias("m"), "sets", of(measures.filter_bytes(m), "filter_bytes"), of(measures.filter_bytes(m, 2), "counting_bytes"), of(measures.triple_bytes(m), "triple_bytes")) for m in (10000, 20000, 30000, 40000, 50000, 60000)))).alias("x")
    return n.select(each).select("x.*")


@query("b4_adjacency_bytes", f"with {q.G1}, {q.DAILY}, {_DEGS} select topic, window_end, cast(8 * sum(coalesce(o, 0) + coalesce(i, 0)) as bigint) as bytes from dr left join dg on dg.v = dr.u group by all")
def b4(spark, d):
    return measures.adjacency_bytes(daily(spark, d), graph.degrees(t.order_succession(spark, d)), TW)


@query("a10_op_counts", f"""with {q.G1}, {q.DAILY}, {_DEGS}, ne as (select event_type as topic, cast(date_trunc('day', ts) as timestamp) + interval 1 day as window_end, count(*) as n from events group by all)
select topic, window_end, count(*) as n_members, max(n) as n_events, cast(max(n) + sum(coalesce(o, 0)) + sum(coalesce(i, 0)) as bigint) as exact_probes, cast(3 * max(n) + count(*) * 1250 as bigint) as filter_probes, cast(sum(coalesce(o, 0)) as bigint) as batch_probes
from dr join ne using (topic, window_end) left join dg on dg.v = dr.u group by all""")
def a10(spark, d):
    act = types(spark, d)
    n = act.groupBy("topic", F.window("ts", "24 hours")["end"].cast("timestamp_ntz").alias("window_end")).agg(F.count(F.lit(1)).alias("n_events"))
    return measures.op_counts(daily(spark, d), graph.degrees(t.order_succession(spark, d)), n, TW, 40_000)


@query("a12_fp_rate", f"""with {q.G1}, {q.DAILY}, {q.firsts('dr', TW, 256)}, {_EVERYONE},
sets as (select topic, window_end, count(*) as n from dr group by all), s as (select sets.topic, sets.window_end, ev.v from sets, ev where not exists (select 1 from dr where dr.topic = sets.topic and dr.window_end = sets.window_end and dr.u = ev.v)),
b as (select topic, window_end, v, len(s) as want, unnest(s) as slot from (select topic, window_end, v, {hashing.slots_sql('v', 256)} as s from s)),
y as (select b.topic, b.window_end, b.v from b join firsts f on f.topic = b.topic and f.window_end = b.window_end and f.slot = b.slot group by b.topic, b.window_end, b.v, b.want having count(*) = b.want),
ny as (select topic, window_end, count(*) as n_positive from y group by all), ns as (select topic, window_end, count(*) as n_strangers from s group by all)
select topic, window_end, n as n_members, n_strangers, coalesce(n_positive, 0) as n_positive, round(pow(1 - pow(1 - 1.0 / 256, 3 * n), 3), 6) as expected_rate from sets join ns using (topic, window_end) left join ny using (topic, window_end)""")
def a12(spark, d):
    own = daily(spark, d)
    found = measures.fp_empirical(snapshot.first_ranks(own, TW, 256), own, graph.degrees(t.order_succession(spark, d)).select("v"), TW, 256)
    return found.select(*TW, "n_members", "n_strangers", "n_positive", r6(measures.fp_rate(F.col("n_members"), 256), "expected_rate"))


@query("a14_drops", f"with {q.G1}, {q.HOURLY}, k as ({q.exact('g1', 'hr', TW)}), s as (select topic, window_end, phi_exact, lag(phi_exact) over (partition by topic order by window_end) - phi_exact as fall from k) select topic, window_end, phi_exact, round(fall, 6) as drop from s where round(fall, 9) >= 0.005")
def a14(spark, d):
    return alerts.drops(m1(spark, d), 0.005).select(*TW, "phi_exact", r6("drop"))


@query("a14_unstable", f"with {q.G1}, {q.HOURLY}, k as ({q.exact('g1', 'hr', TW)}) select topic, window_end, phi_exact from k where phi_exact < 0.96")
def a14u(spark, d):
    return alerts.unstable(m1(spark, d), 0.96)


@query("a16_clustering", f"""with {q.G3}, {q.BRAND}, i as (select x.brand, count(*) as k from br x join g3 e on e.src = x.u and e.src <> e.dst join br y on y.u = e.dst and y.brand = x.brand group by 1), n as (select brand, count(*) as n from br group by 1),
lk as (select distinct x.brand, least(e.src, e.dst) as x, greatest(e.src, e.dst) as y from br x join g3 e on e.src = x.u and e.src <> e.dst join br y on y.u = e.dst and y.brand = x.brand),
en as (select brand, x as v, y as w from lk union all select brand, y, x from lk), dg as (select brand, v, count(*) as k from en group by all),
tr as (select a.brand, a.v, count(*) as t from en a join en b on a.brand = b.brand and a.v = b.v and a.w < b.w join lk c on c.brand = a.brand and c.x = a.w and c.y = b.w group by all),
lc as (select brand, sum(case when k > 1 then coalesce(t, 0) * 2 / (k * (k - 1)) else 0.0 end) as local from dg left join tr using (brand, v) group by brand)
select brand, n as n_members, coalesce(k, 0) as n_internal, round(case when n > 1 then coalesce(k, 0) / (n * (n - 1)) end, 6) as density, round(coalesce(local, 0.0) / n, 6) as local_clustering from n left join i using (brand) left join lc using (brand)""")
def a16(spark, d):
    return measures.clustering(t.basket(spark, d), brands(spark, d), ["brand"]).select("brand", "n_members", "n_internal", r6("density"), r6("local_clustering"))


# workloads

@query("w1_profile", f"""with {q.G1}, k as (select 'k=' || cast(json_extract(props, '$.k') as varchar) as topic, count(*) as n from events group by 1)
select 'users' as metric, cast((select count(*) from (select src from g1 union select dst from g1)) as double) as value union all
select 'average out-degree', round((select count(*) / count(distinct src) from g1), 6) union all
select 'users with an event', (select count(distinct user_id) from events) union all select 'topics', (select count(*) from k) union all
select 'events on topics', (select sum(n) from k) union all select 'topics with support', (select count(*) from k where n >= 100)""")
def w1(spark, d):
    return workloads.profile(spark, d).select("metric", r6("value"))


@query("w2_topics", "select topic, n from (select 'k=' || cast(json_extract(props, '$.k') as varchar) as topic, count(*) as n from events group by 1) where n >= 100")
def w2(spark, d):
    return workloads.supported_topics(spark, d, 100)


_RHYTHM = """rh as (select 'peak' as topic, ts, user_id from events where event_type = 'signup' and day(ts) = 22 union all
select 'weekly', ts, user_id from events where event_type = 'view' and dayofweek(ts) = 5 union all
select 'steady', ts, user_id from events where cast(json_extract(props, '$.k') as integer) = 7 union all
select 'weekdays', ts, user_id from events where event_type = 'click' and dayofweek(ts) between 1 and 5),
hm as (select topic, date_trunc('hour', ts) + (h + 1) * interval 1 hour as window_end, user_id as u, min(ts) as first_ts from rh, range(24) t(h) group by all),
hr as (select *, row_number() over (partition by topic, window_end order by first_ts, u) as r from hm)"""


@query("w3_rhythm_topics", f"with {q.G1}, {_RHYTHM}, {q.adjacency('g1', 'hr', TW, 10000)}, {q.steps('g1', 'hr', TW)} {q.whole(TW)}")
def w3(spark, d):
    return workloads.rhythm_series(spark, d, 10_000).select(*TW, "n_members", r6("phi_exact"), r6("phi_est"))


@query("w4_rhythm_sizes", "\nunion all\n".join(f"select '{name}' as graph, {m} as m, * from (with {getattr(q, g.upper())}, {_RHYTHM}, {q.adjacency(g, 'hr', TW, m)}, {q.steps(g, 'hr', TW)} {q.whole(TW)})" for name, g in (("orders", "g1"), ("reply", "g2")) for m in (10_000, 40_000)))
def w4(spark, d):
    """The rhythm topics at both filter sizes on both graphs."""
    return workloads.rhythm_sizes(spark, d, (10_000, 40_000)).select("graph", "m", *TW, "n_members", r6("phi_exact"), r6("phi_est"))


@query("w5_bucket_m_sweep", "\nunion all\n".join(f"select * from (with {q.G1}, {q.DAILY}, {q.adjacency('g1', 'dr', TW, m)}, {q.steps('g1', 'dr', TW)}, wh as (select topic, window_end, sum(d - lp - a) / sum(d) as phi, sum(d - lp - ahat) / sum(d) as est from st group by all having sum(d) > 0) select {_BUCKET} as bucket, {m} as m, count(*) as n, round(avg(abs(est - phi) / phi), 6) as avg_rel_err from wh where phi <> 0 group by 1)" for m in (128, 256, 512, 1024, 10000)))
def w5(spark, d):
    return workloads.bucket_sweep(t.order_succession(spark, d), daily(spark, d), TW, (128, 256, 512, 1024, 10000)).select("bucket", "m", "n", r6("avg_rel_err"))


@query("w5_topic_m_sweep")
def w5t(spark, d):
    """``w5_bucket_m_sweep`` has the event types in days; here are all supported topics in hourly windows, on two graphs."""
    return workloads.topic_sweep(spark, d, (128, 256, 512, 1024, 10_000, 20_000, 40_000)).select("graph", "bucket", "m", "n", r6("avg_rel_err"))


@query("w6_streaming_accuracy", f"""with recursive {q.G1}, {_RHYTHM}, ex as (select topic, window_end, phi_exact from ({q.exact('g1', 'hr', TW)})), {q.slide('g1', 'act as (select topic, user_id as u, ts from rh)', 30_000)}
select s.topic, s.window_end, s.n_members, ex.phi_exact, s.phi_est from ({q.slid()}) s join ex on ex.topic = s.topic and ex.window_end = s.window_end""")
def w6(spark, d):
    return workloads.slide_series(spark, d, 30_000).select(*TW, "n_members", r6("phi_exact"), r6("phi_est"))


@query("w7_vertex_vs_edge_error")
def w7(spark, d):
    return workloads.vertex_vs_edge(spark, d, (1024, 10_000, 40_000)).select("bucket", "m", "n", r6("err_vertex"), r6("err_edge"))


@query("w8_random_topics")
def w8(spark, d):
    return workloads.random_topics(spark, d, 10, 40_000).select(*TW, "method", "n_members", "n_events", r6("phi"), "ops")


_DRAWN = f"""tp as (select 'k=' || cast(json_extract(props, '$.k') as varchar) as topic, user_id as u, ts from events),
dt as (select topic from (select distinct topic from tp where topic is not null) order by md5(topic || '/1'), topic limit 10),
act as (select tp.* from tp join dt on dt.topic = tp.topic),
ew as (select topic, u, date_trunc('hour', ts) + (h + 1) * interval 1 hour as window_end from act, range(24) t(h)),
ne as (select topic, window_end, count(*) as n from ew group by all), hm as (select distinct * from ew),
sz as (select hm.topic, hm.window_end, count(*) as n_members, sum(coalesce(o, 0)) as o, sum(coalesce(i, 0)) as i from hm left join dg on dg.v = hm.u group by all),
ho as (select distinct topic, u, cast(floor(epoch(ts) / 3600) as bigint) as h from act),
fo as (select *, case when h - lag(h) over w <= 24 then 0 else 1 end as fresh from ho window w as (partition by topic, u order by h)),
isl as (select topic, u, min(h) + 1 as enter, max(h) + 25 as leave from (select topic, u, h, sum(fresh) over (partition by topic, u order by h) as run from fo) group by topic, u, run),
mv as (select topic, enter as h, u from isl union all select topic, leave, u from isl),
md as (select mv.topic, make_timestamp(mv.h * 3600 * 1000000) as window_end, sum(coalesce(o + i, 0)) as deg from mv left join dg on dg.v = mv.u group by all)"""


@query("w8_op_counts", f"""with {q.G1}, {_DEGS}, {_DRAWN}
select s.topic, s.window_end, n_members, n as n_events, cast(n + o + i as bigint) as exact_probes, cast(o as bigint) as batch_probes, cast(3 * n + 1250 * n_members as bigint) as filter_probes, cast(coalesce(deg, 0) as bigint) as sliding_probes, cast(3 * coalesce(deg, 0) + 120000 as bigint) as triple_probes
from sz s join ne on ne.topic = s.topic and ne.window_end = s.window_end left join md on md.topic = s.topic and md.window_end = s.window_end""")
def w8_ops(spark, d):
    """Probes of each method in every hourly window of the ten drawn topics."""
    return workloads.drawn_ops(spark, d, 10, 40_000).select(*TW, "n_members", "n_events", "exact_probes", "batch_probes", "filter_probes", "sliding_probes", "triple_probes")


@query("a6_window_time")
def a6(spark, d):
    """Seconds of each method for all windows of the drawn topics, and for one; ratios to the exact update per event;
    events per second."""
    return spark.createDataFrame(workloads.method_times(spark, d, 10, 40_000), "method string, seconds double, windows long, seconds_per_window double, events_per_second double, speed_up double")


@query("w10_pseudo_topics", "select count(distinct topic) as topics, count(distinct topic) * 5000 as vertex_bytes, count(distinct topic) * 30000 as triple_bytes from (select event_type || '/' || cast(json_extract(props, '$.k') as varchar) || '/' || cast(user_id % 10 as varchar) as topic from events)")
def w10(spark, d):
    return workloads.memory(spark, d, 40_000)


@query("w10_built_filters")
def w10b(spark, d):
    """``w10_pseudo_topics`` gives the bytes by formula; here the filters are built and their packed bytes summed."""
    return workloads.built_memory(spark, d, 40_000)


@query("w11_sample_phi")
def w11(spark, d):
    sizes = [*range(100, 1000, 100), *range(1000, 10_001, 1000)]
    return workloads.walk_accuracy(spark, d, sizes=sizes, runs=5, ms=(1024, 4096, 10_000)).select("size", "m", "n_runs", r6("phi_exact"), r6("phi_est"), r6("rel_err"), r6("low"), r6("high"))


@query("w11_walk_accuracy_40k")
def w11b(spark, d):
    return workloads.walk_accuracy(spark, d, sizes=range(1000, 10_001, 1000), runs=5, ms=(10_000, 40_000)).select("size", "m", "n_runs", r6("phi_exact"), r6("phi_est"), r6("rel_err"), r6("low"), r6("high"))


@query("w12_overlap", "with n as (select date_trunc('day', ts) as day, user_id, count(distinct event_type) as n_topics from events group by all) select n_topics, count(*) as n_users from n group by 1")
def w12(spark, d):
    own = types(spark, d).groupBy(F.date_trunc("day", "ts").alias("day"), "user").agg(F.countDistinct("topic").alias("n_topics"))
    return own.groupBy("n_topics").agg(F.count(F.lit(1)).alias("n_users"))


@query("w14_embedding_labels", "with " + ORACLES["g5_knn_edges"].removeprefix("with ").replace("\nselect src, dst from (select src, dst, row_number()", ",\ng5 as (select src, dst from (select src, dst, row_number()") + "), lb as (select label, vec_id as u from embeddings) " + q.exact("g5", "lb", ["label"]))
def w14(spark, d):
    own = t.table(spark, d, "embeddings").select("label", F.col("vec_id").alias("user"))
    return exact.conductance(t.knn(spark, d), own, ["label"]).select("label", "n_members", r6("phi_exact"))


@query("w14_nations", f"with {q.G1}, nt as (select c_nationkey as nation, c_custkey as u from customer) {q.exact('g1', 'nt', ['nation'])}")
def w14n(spark, d):
    own = t.table(spark, d, "customer").select(F.col("c_nationkey").alias("nation"), F.col("c_custkey").alias("user"))
    return exact.conductance(t.order_succession(spark, d), own, ["nation"]).select("nation", "n_members", r6("phi_exact"))


@query("w15_order_ablation", f"with {q.G3}, {q.BRAND}, {q.adjacency('g3', 'br', ['brand'], 256)}, {q.steps('g3', 'br', ['brand'])} {q.whole(['brand'])}")
def w15(spark, d):
    return snapshot.rank_filter_conductance(t.basket(spark, d), brands(spark, d), ["brand"], 256).select("brand", "n_members", r6("phi_exact"), r6("phi_est"))


@query("w15_order_pathology")
def w15p(spark, d):
    """Every order of M6 that needs no times, over the brands: values and the rate of steps without a certain trend."""
    return workloads.order_ablation(spark, d, ("outdegree_desc", "outdegree_asc", "id"), (256, 1024, 4096)).select("order", "brand", "m", "n_members", r6("phi_exact"), r6("phi_est"), "n_steps", "n_pathological", r6("rate"))


_SEEDS = range(1, 21)


@query("w16_seeds", f"with {q.G1}, {q.DAILY}, {_DEGS}, fx as (select topic, window_end, case when sum(coalesce(o, 0)) > 0 then sum(coalesce(i, 0)) / sum(coalesce(o, 0)) end as flux from dr left join dg on dg.v = dr.u group by all), al as (" + "\nunion all\n".join(f"select * from (with {q.adjacency('g1', 'dr', TW, 256, seed)}, {q.steps('g1', 'dr', TW)} {q.whole(TW, 12)})" for seed in _SEEDS) + ") select topic, window_end, count(*) as n_seeds, round(avg(phi_est), 6) as mean_est, round(max(phi_exact), 6) as phi_exact, round(max((1 - pow(1 - pow(1 - 1.0 / 256, 3 * (n_members - 1)), 3) * (1 + flux)) * phi_exact), 6) as bound from al join fx using (topic, window_end) where phi_exact is not null group by all")
def w16(spark, d):
    """Mean estimate over twenty draws of the hashes, beside the bound that its expectation obeys."""
    return workloads.over_seeds(t.order_succession(spark, d), daily(spark, d), TW, 256, _SEEDS).select(*TW, "n_seeds", r6("mean_est"), r6("phi_exact"), r6("bound"))


# the live tracker, fed by the event file and drained


def _live(spark: SparkSession, d: str, method: str) -> DataFrame:
    """What the tracker has emitted when the feed is drained; windows the watermark has not passed stay open."""
    name = f"cutwatch_live_{method}"
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    feed = spark.readStream.schema(schema).parquet(f"{d}/events*.parquet")
    live = tracker.track(t.by_topic(t.as_activations(feed), ""), t.order_succession(spark, d), method, m=2048)
    scratch = Scratch(spark, name)
    out = f"{scratch.root}/out"
    keep = lambda df, _: df.write.mode("append").parquet(out)
    run = live.writeStream.outputMode("update").option("checkpointLocation", f"{scratch.root}/state").foreachBatch(keep).trigger(availableNow=True).start()
    run.awaitTermination()
    got = spark.read.schema("topic string, window_end timestamp, n_members long, phi_est double").parquet(out)
    return got.select("topic", F.col("window_end").cast("timestamp_ntz").alias("window_end"), "n_members", r6("phi_est"))


_CLOSED = "where x <= (select cast(floor((epoch(max(ts)) - 3600) / 3600) as bigint) from events)"


@query("m12_live_triple", f"with recursive {q.G1}, {q.slide('g1', q.BY_TYPE, 2048)} {q.slid(_CLOSED)}")
def m12(spark, d):
    return _live(spark, d, "triple")


@query("m13_live_rank", f"with {q.G1}, {q.HOURLY}, {q.adjacency('g1', 'hr', TW, 2048)}, {q.steps('g1', 'hr', TW)} select topic, window_end, n_members, phi_est from ({q.whole(TW)}) where epoch(window_end) / 3600 <= (select floor((epoch(max(ts)) - 3600) / 3600) from events)")
def m13(spark, d):
    return _live(spark, d, "rank")


# the SQL surface


@query("o_sql_phi", f"select topic, window_end, n_members, phi_exact, phi_est from (with {q.G1}, {q.DAILY}, {q.adjacency('g1', 'dr', TW, 256)}, {q.steps('g1', 'dr', TW)} {q.whole(TW, 9)}) where phi_exact < 0.99".replace("n_members, phi_exact, phi_est from (with", "n_members, round(phi_exact, 6) as phi_exact, round(phi_est, 6) as phi_est from (with", 1))
def o_sql_phi(spark, d):
    sql.install(spark, d)
    return spark.sql("select topic, window_end, n_members, round(phi_exact, 6) as phi_exact, round(phi_est, 6) as phi_est from cut_phi where round(phi_exact, 9) < 0.99")


_VERTEX_SLOTS = f"with {q.G1} select v, unnest({hashing.slots_sql('v', 256)}) as slot from (select src as v from g1 union select dst from g1)"


@query("o_sql_slots", _VERTEX_SLOTS)
def o_sql_slots(spark, d):
    sql.install(spark, d)
    return spark.sql("select v, explode(own) as slot from (select v, cut_slots(v, 256) as own from cut_vertices)")


@query("o_udtf_slots", _VERTEX_SLOTS)
def o_udtf(spark, d):
    sql.install(spark, d)
    return spark.sql("select v, slot from cut_vertices, lateral cut_slot_rows(v, 256)")


@query("o_udaf_filter_or", f"with {q.DAILY} select topic, window_end, count(distinct slot) as n_bits from (select topic, window_end, unnest({hashing.slots_sql('u', 256)}) as slot from dm) group by all")
def o_udaf(spark, d):
    """Filters of a day's members, merged from those of its members alone by an aggregate function."""
    own = windows.members(types(spark, d), "tumbling").withColumn("f", filters.pack(hashing.slots("user", 256), 256))
    merged = own.groupBy(*TW).agg(sql.filter_or("f").alias("f"))
    return merged.select(*TW, F.size(filters.unpack(F.col("f"), 256)).cast("long").alias("n_bits"))


# operators around the methods

@query("o_text_topics", r"select word, count(*) as n, count(distinct doc_id) as n_docs from (select doc_id, unnest([x for x in regexp_split_to_array(lower(text), '[^\p{L}]+') if x <> '']) as word from documents) group by word having count(*) >= 50")
def o1(spark, d):
    w = t.table(spark, d, "documents").select("doc_id", F.explode(t.words(F.col("text"))).alias("word"))
    return w.groupBy("word").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("doc_id").alias("n_docs")).filter("n >= 50")


@query("o_url_topics", "select lower(regexp_extract(url, '://([^/?#]*)', 1)) as host, count(*) as n from pages group by 1")
def o2(spark, d):
    return t.table(spark, d, "pages").groupBy(t.url_host(F.col("url")).alias("host")).agg(F.count(F.lit(1)).alias("n"))


@query("o_conversation_terms", r"select role, word, count(*) as n from (select role, unnest([x for x in regexp_split_to_array(lower(text), '[^\p{L}]+') if x <> '']) as word from conversations) group by all having count(*) >= 20")
def o3(spark, d):
    w = t.table(spark, d, "conversations").select("role", F.explode(t.words(F.col("text"))).alias("word"))
    return w.groupBy("role", "word").agg(F.count(F.lit(1)).alias("n")).filter("n >= 20")


_DAYERR = f"{q.G1}, {q.DAILY}, {q.adjacency('g1', 'dr', TW, 256)}, {q.steps('g1', 'dr', TW)}, wh as (select topic, window_end, count(*) as n_members, sum(d - lp - a) / sum(d) as phi, sum(d - lp - ahat) / sum(d) as est from st group by all having sum(d) > 0), er as (select topic, {_BUCKET} as bucket, abs(est - phi) / phi as err from wh where phi <> 0)"


def _dayerr(spark, d):
    whole = snapshot.rank_filter_conductance(t.order_succession(spark, d), daily(spark, d), TW, 256).filter("phi_exact <> 0")
    return whole.select("topic", measures.bucket(F.col("phi_exact")).alias("bucket"), measures.relative_error(F.col("phi_exact"), F.col("phi_est")).alias("err"))


def _sets_query(name: str, sql: str, how) -> None:
    @query(name, f"with {_DAYERR} select topic, bucket, count(*) as n, round(avg(err), 6) as avg_err from er group by {sql}")
    def run(spark, d):
        return how(_dayerr(spark, d)).agg(F.count(F.lit(1)).alias("n"), r6(F.avg("err"), "avg_err"))


_sets_query("o_cube_errors", "cube (topic, bucket)", lambda df: df.cube("topic", "bucket"))
_sets_query("o_rollup", "rollup (topic, bucket)", lambda df: df.rollup("topic", "bucket"))
_sets_query("o_grouping_sets", "grouping sets ((topic), (bucket))", lambda df: df.groupingSets([["topic"], ["bucket"]], "topic", "bucket"))


@query("o_pivot_m", "select topic, window_end, max(case when m = 256 then phi_est end) as m256, max(case when m = 1024 then phi_est end) as m1024 from (" + "\nunion all\n".join(f"select *, {m} as m from (with {q.G1}, {q.DAILY}, {q.adjacency('g1', 'dr', TW, m)}, {q.steps('g1', 'dr', TW)} {q.whole(TW)})" for m in (256, 1024)) + ") group by all")
def o_pivot(spark, d):
    e, own = t.order_succession(spark, d), daily(spark, d)
    each = [snapshot.rank_filter_conductance(e, own, TW, m).select(*TW, F.lit(f"m{m}").alias("m"), r6("phi_est")) for m in (256, 1024)]
    return each[0].union(each[1]).groupBy(*TW).pivot("m", ["m256", "m1024"]).agg(F.first("phi_est"))


@query("o_asof_phi", f"with {q.G1}, {q.HOURLY}, k as ({q.exact('g1', 'hr', TW)}) select e.event_id, e.event_type as topic, k.phi_exact from events e asof left join k on e.event_type = k.topic and e.ts >= k.window_end")
def o_asof(spark, d):
    known = m1(spark, d).select("topic", F.col("window_end").alias("at"), F.lit(0).alias("late"), F.lit(None).cast("long").alias("event_id"), "phi_exact")
    asked = types(spark, d).select("topic", F.col("ts").cast("timestamp_ntz").alias("at"), F.lit(1).alias("late"), "event_id", F.lit(None).cast("double").alias("phi_exact"))
    w = W.partitionBy("topic").orderBy("at", "late").rowsBetween(W.unboundedPreceding, 0)
    last = F.last(F.when(F.col("late") == 0, F.struct("phi_exact")), ignorenulls=True).over(w)
    return known.union(asked).withColumn("k", last).filter("late = 1").select("event_id", "topic", F.col("k.phi_exact").alias("phi_exact"))


@query("o_semi_members", f"with {q.G1} select c_custkey from customer where exists (select 1 from events where user_id = c_custkey)")
def o_semi(spark, d):
    return t.table(spark, d, "customer").select("c_custkey").join(types(spark, d).select(F.col("user").alias("c_custkey")), "c_custkey", "left_semi")


@query("o_anti_members", "select c_custkey from customer where not exists (select 1 from events where user_id = c_custkey)")
def o_anti(spark, d):
    return t.table(spark, d, "customer").select("c_custkey").join(types(spark, d).select(F.col("user").alias("c_custkey")), "c_custkey", "left_anti")


@query("o_setops", "(select user_id as \"user\" from events where event_type = 'click' and ts < '2024-01-04' intersect select user_id from events where event_type = 'purchase' and ts < '2024-01-04') except select user_id from events where event_type = 'signup' and ts < '2024-01-04'")
def o_sets(spark, d):
    of = lambda k: t.by_topic(t.activations(spark, d, [k]), "").filter("ts < timestamp'2024-01-04'").select("user")
    return of("click").intersect(of("purchase")).subtract(of("signup"))


@query("o_setops_all", "(select user_id as \"user\" from events where event_type = 'click' intersect select user_id from events where event_type = 'purchase') except select user_id from events where event_type = 'signup'")
def o_sets_all(spark, d):
    """``o_setops`` over whole events; both may be empty where every user has signed up."""
    of = lambda k: t.by_topic(t.activations(spark, d, [k]), "").select("user")
    return of("click").intersect(of("purchase")).subtract(of("signup"))


@query("o_topk_per_topic", "select topic, \"user\", n from (select event_type as topic, user_id as \"user\", count(*) as n, row_number() over (partition by event_type order by count(*) desc, user_id) as nth from events group by 1, 2) where nth <= 3")
def o_topk(spark, d):
    n = types(spark, d).groupBy("topic", "user").agg(F.count(F.lit(1)).alias("n"))
    return n.withColumn("nth", F.row_number().over(W.partitionBy("topic").orderBy(F.desc("n"), "user"))).filter("nth <= 3").select("topic", "user", "n")


@query("o_json_props", "select cast(json_extract(props, '$.k') as integer) as k, count(*) as n, round(avg(value), 6) as mean_value from events group by 1")
def o_json(spark, d):
    return t.table(spark, d, "events").groupBy(F.from_json("props", "k int")["k"].alias("k")).agg(F.count(F.lit(1)).alias("n"), r6(F.avg("value"), "mean_value"))
