"""Worked examples, loops over the stepwise meaning, invariants and edge cases."""

from __future__ import annotations

import inspect
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from cutwatch.functions import filters, hashing, measures
from cutwatch.operators import brute, exact, graph, snapshot, triples, windows
from cutwatch.plans import queries as q
from cutwatch.plans import workloads
from cutwatch.sources import stores
from cutwatch.sources import tables as t

H1 = [(1, 2), (2, 3), (3, 1), (3, 8), (4, 5), (5, 9), (6, 4), (7, 1), (7, 4), (7, 10), (2, 7), (5, 7)]
H2 = [(1, 1), (1, 2), (2, 1), (2, 3), (4, 1)]


def edges_of(spark, pairs):
    return spark.createDataFrame(pairs, "src long, dst long")


def ranked_of(spark, users, c="x"):
    return spark.createDataFrame([(c, u, i + 1) for i, u in enumerate(users)], "c string, user long, rank int")


def rows(df, *cols):
    return [tuple(r) for r in df.select(*cols).orderBy(*cols).collect()]


@pytest.mark.parametrize(("id_", "m", "want"), [(0, 256, [157, 51, 201]), (0, 40000, [15901, 4083, 32265]), (1, 256, [205, 240, 19]), (7, 40000, [7531, 25438, 3345]), (149, 256, [102, 60, 18])])
def test_slots_known_values(spark, id_, m, want):
    got = spark.createDataFrame([(id_,)], "i long").select(hashing.slots("i", m)).first()[0]
    assert got == want
    assert sorted(triples.Shape(m).slots(np.array([id_]))) == sorted(want)


def test_slots_reject_negative_and_pass_null(spark):
    assert spark.createDataFrame([(None,)], "i long").select(hashing.slots("i", 256)).first()[0] is None
    with pytest.raises(Exception, match="negative"):
        spark.createDataFrame([(-1,)], "i long").select(hashing.slots("i", 256)).collect()
    assert len(spark.range(1).select(hashing.slots("id", 256, family="xxhash")).first()[0]) <= 3


def test_pairing(spark):
    known = [(0, 0, 0), (1, 0, 1), (0, 1, 2), (2, 0, 3), (7, 1, 37), (1, 7, 43), (2**31 - 1, 2**31 - 1, 9223372032559808512)]
    df = spark.createDataFrame(known, "a long, b long, z long")
    got = df.select("z", hashing.pair_id("a", "b").alias("p"), hashing.pair_id("a", "b", wide=True).alias("w"), hashing.unpair_id("z").alias("u"), "a", "b").collect()
    for r in got:
        assert r.p == r.z == int(r.w) and (r.u.a, r.u.b) == (r.a, r.b)
    with pytest.raises(Exception, match="out of range"):
        spark.createDataFrame([(2**31, 0)], "a long, b long").select(hashing.pair_id("a", "b")).collect()


@pytest.mark.parametrize(("l", "m", "want"), [(10, 256, 0.00136), (52, 256, 0.095418), (450, 10000, 0.002014), (10000, 10000, 0.857972), (10000, 40000, 0.146895)])
def test_false_positive_rate(spark, l, m, want):  # noqa: E741
    assert spark.range(1).select(measures.fp_rate(F.lit(l), m)).first()[0] == pytest.approx(want, abs=1e-5)


def test_filters_have_no_false_negatives_and_combine(spark):
    df = spark.createDataFrame([("a", i) for i in range(40)] + [("b", i) for i in range(30, 70)], "k string, e long")
    f = filters.build(df, ["k"], "e", 512)
    assert df.join(f, "k").filter(~filters.member(F.col("f"), F.col("e"), 512)).count() == 0
    dense = filters.build(df, ["k"], "e", 512, encoding="dense")
    assert df.join(dense, "k").filter(~filters.member_dense(F.col("f"), F.col("e"), 512)).count() == 0
    both = f.filter("k = 'a'").select(F.col("f").alias("x")).join(f.filter("k = 'b'").select(F.col("f").alias("y")), F.lit(True))
    r = both.select("x", "y", filters.intersect(F.col("x"), F.col("y")).alias("i"), filters.union(F.col("x"), F.col("y")).alias("u")).first()
    assert set(r.i) == set(r.x) & set(r.y) and set(r.u) == set(r.x) | set(r.y)
    d = dense.filter("k = 'a'").select(F.col("f").alias("x")).join(dense.filter("k = 'b'").select(F.col("f").alias("y")), F.lit(True))
    n = d.select(filters.popcount(filters.intersect_dense(F.col("x"), F.col("y"))), filters.popcount(filters.union_dense(F.col("x"), F.col("y")))).first()
    assert (n[0], n[1]) == (len(r.i), len(r.u))
    full = spark.range(1).select(filters.estimate(F.lit(512), 512)).first()[0]
    assert full == 512.0


def test_packed_filters_round_trip(spark):
    df = spark.createDataFrame([("a", i % 9) for i in range(40)], "k string, e long")
    cf = filters.as_map(filters.counting_build(df, ["k"], "e", 64), ["k"])
    r = cf.select("f", filters.unpack(filters.pack(F.col("f"), 64, 2), 64, 2).alias("g"), F.octet_length(filters.pack(F.col("f"), 64, 2)).alias("n")).first()
    assert r.f == r.g and r.n == 16 and max(r.f.values()) == 3


def test_worked_example_prefixes(spark):
    want = [1, 2 / 3, 2 / 5, 1 / 2, 1 / 2, 4 / 9, 1 / 4]
    e, own = edges_of(spark, H1), ranked_of(spark, range(1, 8))
    got = exact.prefix_conductance(e, own, ["c"]).orderBy("rank").collect()
    assert [r.phi_exact for r in got] == pytest.approx(want)
    for mode in snapshot.MODES[:3]:
        est = snapshot.prefix_conductance(e, own, ["c"], 40_000, mode=mode).orderBy("rank").collect()
        assert [r.phi_est for r in est] == pytest.approx(want)
    assert [r.a for r in est] == [0, 1, 2, 0, 1, 1, 4]


def test_worked_example_loops_and_isolated(spark):
    e = edges_of(spark, H2)
    got = exact.prefix_conductance(e, ranked_of(spark, [1, 2, 4, 5]), ["c"]).orderBy("rank").collect()
    assert [r.phi_exact for r in got] == pytest.approx([1 / 2, 1 / 4, 1 / 5, 1 / 5])
    alone = exact.conductance(e, ranked_of(spark, [5]), ["c"]).first()
    assert alone.phi_exact is None and alone.n_members == 1
    assert exact.conductance(e, ranked_of(spark, [1, 2, 3, 4]), ["c"]).first().phi_exact == 0
    assert exact.conductance(e, ranked_of(spark, [1]).limit(0), ["c"]).count() == 0


def _ids(pairs, v):
    pair = lambda a, b: (a + b) * (a + b + 1) // 2 + b
    return np.array([pair(a, b) for a, b in pairs if a == v]), np.array([pair(a, b) for a, b in pairs if b == v])


def test_worked_example_triples():
    shape = triples.Shape(60_000)
    of = lambda vs: triples.triple_of(shape, [_ids(H1, v) for v in vs])
    u, left = of(range(1, 7)), of([2, 5])
    assert triples.phi(shape, u) == pytest.approx(4 / 9) and triples.phi(shape, left) == 1
    rest = triples.minus(shape, u, left)
    assert triples.phi(shape, rest) == pytest.approx(3 / 5)
    assert triples.phi(shape, triples.union(shape, rest, of([7]))) == pytest.approx(1 / 2)
    assert triples.phi(shape, triples.slide(shape, u, [_ids(H1, 2), _ids(H1, 5)], [_ids(H1, 7)])) == pytest.approx(1 / 2)


def test_triple_algebra_on_random_sets():
    draw, shape = random.Random(4), triples.Shape(200_000, counter_bits=8)
    for _ in range(20):
        pairs = list({(draw.randrange(12), draw.randrange(12)) for _ in range(40)})
        order = draw.sample(range(12), 8)
        a, b = order[:5], order[5:]
        whole = triples.triple_of(shape, [_ids(pairs, v) for v in order])
        inside = [p for p in pairs if p[0] in order and p[1] in order]
        assert shape.count(whole.inner) == pytest.approx(len(inside))
        gone = triples.minus(shape, whole, triples.triple_of(shape, [_ids(pairs, v) for v in b]))
        want = triples.triple_of(shape, [_ids(pairs, v) for v in a])
        slow = triples.empty(shape)
        for v in a:
            slow = triples.union(shape, slow, triples.single(shape, *_ids(pairs, v)))
        assert all((getattr(slow, n) == getattr(want, n)).all() for n in ("inner", "into", "outof"))
        assert all((getattr(gone, n) == getattr(want, n)).all() for n in ("inner", "into", "outof"))


def _loop(pairs, order, m):
    """The scan of the set with a running filter, one member after another."""
    shape, filter_, out, den, series = triples.Shape(m), set(), 0, 0, []
    for u in order:
        near = [b for a, b in pairs if a == u and b != u] + [a for a, b in pairs if b == u and a != u]
        d = sum(a == u for a, _ in pairs)
        loop = (u, u) in pairs
        den += d
        out += d - loop - sum(set(shape.slots(np.array([v]))) <= filter_ for v in near)
        filter_ |= set(shape.slots(np.array([u])))
        series.append(out / den if den else None)
    return series


@pytest.mark.parametrize("m", [16, 64, 1024])
def test_apparent_ranks_equal_the_scan(spark, m):
    draw = random.Random(m)
    pairs = list({(draw.randrange(40), draw.randrange(40)) for _ in range(200)})
    order = draw.sample(range(40), 20)
    got = snapshot.prefix_conductance(edges_of(spark, pairs), ranked_of(spark, order), ["c"], m).orderBy("rank").collect()
    for r, want in zip(got, _loop(set(pairs), order, m), strict=True):
        assert (r.phi_est is None and want is None) or r.phi_est == pytest.approx(want)
        assert r.phi_est is None or r.phi_est <= r.phi_exact + 1e-12


def test_theory_on_the_succession_graph(spark, sf):
    e, own = t.order_succession(spark, sf), q.daily(spark, sf)
    s = snapshot.prefix_conductance(e, own, q.TW, 32).cache()
    assert measures.one_sided(s).first().violations == 0
    assert measures.trend_guarantee(s, q.TW).filter("cover = 'strict' and not holds").count() == 0
    assert measures.increment_lemma(s, q.TW).filter("smaller <> predicted").count() == 0
    assert measures.error_identity(s, q.TW).filter("abs(gap - identity) > 1e-9").count() == 0
    wide = snapshot.step_errors(e, own, q.TW, 32, mode="universe").select(*q.TW, "rank", F.col("ahat").alias("w"))
    assert s.join(wide, [*q.TW, "rank"]).filter("w < ahat or ahat < a").count() == 0


def test_error_falls_with_the_filter_size(spark, sf):
    rows_ = workloads.walk_accuracy(spark, sf, (50, 100), 2, (256, 1024, 8192)).groupBy("m").agg(F.avg("rel_err").alias("e")).orderBy("m").collect()
    errs = [r.e for r in rows_]
    assert errs == sorted(errs, reverse=True) and errs[-1] < 0.1


def test_sliding_equals_recomputing(spark, sf):
    e, act = t.order_succession(spark, sf), q.types(spark, sf)
    a = exact.sliding(e, act).select(*q.TW, "n_members", "n_out", "n_from")
    b = exact.hourly(e, act).select(*q.TW, "n_members", "n_out", "n_from")
    assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


def test_fold_equals_exact_with_long_filters(spark, sf):
    e, act = t.order_succession(spark, sf), q.types(spark, sf)
    est = triples.replay(e, act, 200_000, counter_bits=8, refresh_every=50)
    both = est.join(exact.sliding(e, act).withColumnRenamed("n_members", "n"), q.TW)
    assert both.count() == est.count()
    assert both.filter("n <> n_members or abs(coalesce(phi_est, -1) - coalesce(phi_exact, -1)) > 1e-6").count() == 0


def test_windows_at_the_hour_and_reentry(spark):
    act = spark.createDataFrame([(1, "2024-01-02 10:00:00", 5, "a"), (2, "2024-01-02 10:59:59", 6, "a"), (3, "2024-01-03 10:30:00", 5, "a")], "event_id long, ts string, user long, topic string").withColumn("ts", F.to_timestamp("ts"))
    own = windows.hop_members(act).filter("user = 5").agg(F.min("window_end"), F.max("window_end"), F.count("*")).first()
    assert [str(own[0]), str(own[1]), own[2]] == ["2024-01-02 11:00:00", "2024-01-04 10:00:00", 48]
    change = rows(windows.deltas(act).filter("user = 5"), F.col("window_end").cast("string"), "change")
    assert change == [("2024-01-02 11:00:00", 1), ("2024-01-04 11:00:00", -1)]
    assert windows.members(act, "tumbling").count() == 3 and windows.members(act, "session").count() == 3


def test_graph_operators(spark):
    e = edges_of(spark, [(1, 2), (2, 3), (3, 1), (3, 4), (5, 1), (1, 2)])
    assert rows(graph.largest_scc(e), "v") == [(1,), (2,), (3,)]
    assert rows(graph.degrees(e.distinct()), "v", "out_deg", "in_deg")[0] == (1, 1, 2)
    assert graph.symmetrise(e).count() == 10 and graph.normalise(e).count() == 5
    complete = edges_of(spark, [(a, b) for a in range(12) for b in range(12)])
    assert tuple(brute.graph_conductance(complete).first()) == pytest.approx((1 / 12, 2**11 - 1, 11))


def test_store_metadata_is_checked(spark, tmp_path):
    stores.write(stores.build_vertex_store(edges_of(spark, H1), 256), f"file://{tmp_path}/s")
    assert stores.read(spark, f"file://{tmp_path}/s", m=256).count() == 10
    with pytest.raises(ValueError, match="has m=256"):
        stores.read(spark, f"file://{tmp_path}/s", m=512)
    es = stores.build_edge_store(edges_of(spark, H1), 256)
    assert es.filter("size(in_cf) = 0 and in_deg > 0").count() == 0


def test_walks_do_not_depend_on_the_size_of_the_graph(spark):
    e = spark.createDataFrame([(i, j) for i in range(30) for j in ((3 * i + 1) % 30, (i + 7) % 33)] + [(40, 41), (41, 40)], "src long, dst long")
    near = workloads.random_walks(e, (5, 32, 100), 2).collect()
    far = workloads.random_walks(e, (5, 32, 100), 2, max_edges=10).collect()
    assert sorted(near) == sorted(far)
    assert all(sum(r.size == s and r.run == n for r in near) == min(s, 32) for s in (5, 32, 100) for n in range(2))


def test_order_ablation_runs_every_order(spark, sf):
    got = q.QUERIES["w15_order_pathology"](spark, sf).collect()
    assert {r["order"] for r in got} == {"outdegree_desc", "outdegree_asc", "id"}
    by_id = {r.brand: (r.n_members, r.phi_exact, r.phi_est) for r in q.QUERIES["w15_order_ablation"](spark, sf).collect()}
    assert {r.brand: (r.n_members, r.phi_exact, r.phi_est) for r in got if r["order"] == "id" and r.m == 256} == by_id
    assert len({(r.brand, r.phi_exact) for r in got}) == len(by_id) and all(r.n_pathological <= r.n_steps for r in got if r.n_steps)


def test_set_operations_and_toy_take_whole_tables(spark, sf):
    of = lambda k: {r.user for r in t.by_topic(t.activations(spark, sf, [k]), "").select("user").collect()}
    assert {r.user for r in q.QUERIES["o_setops_all"](spark, sf).collect()} == (of("click") & of("purchase")) - of("signup")
    names = {r.n_nationkey for r in spark.read.parquet(f"{sf}/nation.parquet").join(spark.read.parquet(f"{sf}/region.parquet"), F.col("n_regionkey") == F.col("r_regionkey")).filter("r_name in ('AFRICA', 'EUROPE')").collect()}
    pairs = sorted((r.src, r.dst) for r in t.nation_trade(spark, sf).collect() if r.src in names and r.dst in names and r.src != r.dst)
    ids = {v: i for i, v in enumerate(sorted({x for e in pairs for x in e}))}
    phis = []
    for mask in range(1, (1 << len(ids)) - 1):
        inside = [not mask >> ids[d] & 1 for s, d in pairs if mask >> ids[s] & 1]
        phis += [(sum(inside) / len(inside), mask)] if inside else []
    assert [(r.phi, r.mask) for r in q.QUERIES["m9_graph_conductance_whole"](spark, sf).collect()] == [(round(min(phis)[0], 6), min(phis)[1])]


def test_random_topics_run_every_method(spark, sf):
    got = workloads.random_topics(spark, sf, 2, 40_000).cache()
    by = {k: {(r.topic, r.window_end): r.phi for r in got.filter(F.col("method") == k).collect()} for k in ("exact per event", "exact batch", "exact sliding", "vertex filter", "triple sliding")}
    batch = by["exact batch"]
    assert batch and all(v.keys() == batch.keys() for v in by.values())
    for k in ("exact per event", "exact sliding"):
        assert all(v is batch[w] is None or abs(v - batch[w]) < 1e-12 for w, v in by[k].items())
    assert all(v is batch[w] is None or v <= batch[w] + 1e-12 for w, v in by["vertex filter"].items())
    assert got.filter("ops is null or ops < 0").isEmpty()


def test_built_filters_take_what_the_formula_says(spark, sf):
    a, b = workloads.built_memory(spark, sf, 512).first(), workloads.memory(spark, sf, 512).first()
    assert tuple(a) == tuple(b)


def test_sweeps_take_every_supported_topic_and_window(spark, sf):
    act = t.by_topic(t.activations(spark, sf), "k=")
    many = [r.topic for r in act.groupBy("topic").count().filter("count >= 12").collect()]
    own = windows.hop_members(act.filter(F.col("topic").isin(many)))
    want = {}
    for name, e in (("orders", t.order_succession(spark, sf)), ("reply", t.reply(spark, sf))):
        want[name] = exact.conductance(e, own, q.TW).filter("phi_exact <> 0").count()
    got = workloads.topic_sweep(spark, sf, (256, 40_000), 12).groupBy("graph", "m").agg(F.sum("n").alias("n")).collect()
    assert len(many) > 1 and {(r.graph, r.m): r.n for r in got} == {(k, m): n for k, n in want.items() for m in (256, 40_000)}
    both = workloads.vertex_vs_edge(spark, sf, (40_000,), 12).agg(F.sum("n").alias("n")).first()
    assert both.n == want["orders"]


def test_universe_in_blocks(spark, sf):
    e, own = t.order_succession(spark, sf), q.daily(spark, sf)
    one, many = (snapshot.overlaps(e, own, q.TW, 256, mode="universe", max_universe=n) for n in (100_000, 60))
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, many.collect()))


def test_walks_by_joins_are_connected(spark):
    e = edges_of(spark, [(i, (i * 7 + j) % 30) for i in range(30) for j in range(3)]).distinct()
    starts = spark.range(5).select(F.col("id").alias("walk"), F.col("id").alias("v"))
    path = workloads.walk_steps(e, starts, 6, every=3)
    assert path.count() == 35
    a, b = path.toDF("walk", "step", "src"), path.select("walk", (F.col("step") - 1).alias("step"), F.col("v").alias("dst"))
    assert a.join(b, ["walk", "step"]).join(e, ["src", "dst"], "left_anti").count() == 0


def test_default_plans_stay_in_the_jvm(spark, sf):
    own = q.hourly(spark, sf)
    df = snapshot.rank_filter_conductance(t.order_succession(spark, sf), own, q.TW, 256)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan
    some = t.table(spark, sf, "events").filter("event_type = 'click'").select("user_id")
    scan = some._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(event_type), EqualTo(event_type,click)]" in scan and "value" not in scan.split("ReadSchema")[1]


def test_bucketed_store_joins_without_shuffling_it(spark, sf, tmp_path):
    e = t.order_succession(spark, sf)
    stores.write(stores.build_vertex_store(e, 256, loops=False), f"file://{tmp_path}/s", buckets=4, table="kept_store")
    kept = spark.table("kept_store")
    own = q.daily(spark, sf).select("user").distinct()
    plan = kept.join(own.withColumnRenamed("user", "v").hint("merge"), "v")._jdf.queryExecution().executedPlan().toString()
    scan = plan[plan.index("FileScan") if plan.index("FileScan") < plan.rindex("FileScan") else 0 :]
    assert "Bucketed: true" in scan
    a = rows(snapshot.estimate(None, q.daily(spark, sf), q.TW, 256, mode="fill_log", store=kept), *q.TW, "phi_est")
    b = rows(snapshot.rank_filter_conductance(e, q.daily(spark, sf), q.TW, 256, mode="fill_log"), *q.TW, "phi_est")
    assert len(a) == len(b) and all(x[:2] == y[:2] and (x[2] is None and y[2] is None or abs(x[2] - y[2]) < 1e-9) for x, y in zip(a, b, strict=True))
    with pytest.raises(ValueError):
        snapshot.estimate(e, q.daily(spark, sf), q.TW, 256, store=kept)
    with pytest.raises(ValueError):
        stores.read(spark, f"file://{tmp_path}/s", m=512)
    spark.sql("drop table kept_store")


def test_readers_take_every_format(spark, tmp_path):
    e = edges_of(spark, H1)
    (tmp_path / "e.tsv").write_text("# comment\n" + "".join(f"{a}\t{b}\n" for a, b in H1))
    for kind in ("json", "orc", "parquet"):
        e.write.format(kind).save(f"file://{tmp_path}/{kind}")
        assert rows(t.read_edges(spark, f"file://{tmp_path}/{kind}", kind), "src", "dst") == sorted(H1)
    assert rows(t.read_edges(spark, f"file://{tmp_path}/e.tsv"), "src", "dst") == sorted(H1)


@pytest.mark.parametrize("counters", [2, 4, 8])
@pytest.mark.parametrize("kind", ["clamp", "sticky"])
def test_slots_fold_like_whole_filters(spark, counters, kind):
    """The fold by slots against ``slide`` on whole arrays, over random sets, loops included."""
    draw = random.Random(counters)
    e = list({(draw.randrange(12), draw.randrange(12)) for _ in range(60)})
    act = [(i, f"2024-01-0{draw.randint(1, 3)} {draw.randint(0, 23):02}:30:00", draw.randrange(12), "x") for i in range(40)]
    a = spark.createDataFrame(act, "event_id long, ts string, user long, topic string").withColumn("ts", F.to_timestamp("ts"))
    got = {r.window_end: (r.n_members, r.phi_est) for r in triples.replay(edges_of(spark, e), a, 32, counter_bits=counters, on_saturate=kind).collect()}
    shape, state, held = triples.Shape(32, counter_bits=counters, on_saturate=kind), None, set()
    state = triples.empty(shape)
    pair = lambda x, y: (x + y) * (x + y + 1) // 2 + y
    ids = {u: (np.array([pair(x, y) for x, y in e if x == u], int), np.array([pair(x, y) for x, y in e if y == u], int)) for u in range(12)}
    changes = {}
    for r in windows.deltas(a).collect():
        changes.setdefault(r.window_end, {1: [], -1: []})[r.change].append(r.user)
    for at in sorted(changes):
        leave, enter = sorted(changes[at][-1]), sorted(changes[at][1])
        state, held = triples.slide(shape, state, [ids[u] for u in leave], [ids[u] for u in enter]), held - set(leave) | set(enter)
        if held:
            n, value = got[at]
            want = triples.phi(shape, state)
            assert n == len(held) and (value is None and want is None or abs(value - want) < 1e-12)


def test_null_activity_takes_no_part(spark):
    a = spark.createDataFrame([(1, "2024-01-01 01:30:00", 1, "x"), (2, None, 2, "x"), (3, "2024-01-01 01:40:00", None, "x"), (4, "2024-01-01 02:00:00", 3, None)], "event_id long, ts string, user long, topic string").withColumn("ts", F.to_timestamp("ts"))
    got = triples.replay(edges_of(spark, H1), a, 64).collect()
    assert {(r.topic, r.n_members) for r in got} == {("x", 1)} and len(got) == 24
    assert triples.replay(edges_of(spark, H1), a.limit(0), 64).count() == 0


def test_walks_get_the_graph_in_parts(spark, monkeypatch):
    """Neither the number of parts nor the width of ids changes a sample; a graph of more than 12,000,000 edges, as that of
    ten million line items, is broadcast too and takes no join a step."""
    monkeypatch.setattr(workloads, "_far_walks", lambda *_: pytest.fail("a join a step"))
    e = spark.createDataFrame([(i, (i * k + 1) % 64) for i in range(60) for k in (3, 5, 7)], "src long, dst long").distinct()
    whole = sorted(workloads.random_walks(e, (5, 32, 64), 2).collect())
    monkeypatch.setattr(workloads, "PART", 10)
    assert sorted(workloads.random_walks(e, (5, 32, 64), 2).collect()) == whole
    wide = e.select(*((F.col(c) * 2**33 - 7).alias(c) for c in ("src", "dst")))
    assert sorted((r.size, r.run, (r.user + 7) // 2**33, r.rank) for r in workloads.random_walks(wide, (5, 32, 64), 2).collect()) == [tuple(r) for r in whole]
    assert inspect.signature(workloads.random_walks).parameters["max_edges"].default >= 36_000_000
