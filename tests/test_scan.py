"""The array scan against the joins that it stands for, and plans that broadcast no members."""

from __future__ import annotations

import random
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from cutwatch.operators import exact, scan, snapshot, triples, windows
from cutwatch.plans import queries as q
from cutwatch.plans import workloads
from cutwatch.sources import stores
from cutwatch.sources import tables as t


def _same(a, b, *cols):
    a, b = (sorted((tuple(r) for r in x.select(*cols).collect()), key=repr) for x in (a, b))
    assert a == b


def _odd(spark, seed):
    draw = random.Random(seed)
    edges = spark.createDataFrame(sorted({(draw.randrange(40), draw.randrange(40)) for _ in range(300)}), "src long, dst long")
    own = [(k, u, None) for k in ("a", "b", None) for u in sorted(draw.sample(range(50), 25))]
    return edges, windows.rank_members(spark.createDataFrame(own, "topic string, user long, first_ts timestamp_ntz"), ["topic"], "id")


def test_scan_equals_the_joins(spark, monkeypatch):
    for seed, m, near in ((1, 64, 8_000_000), (2, 7, 90)):
        edges, own = _odd(spark, seed)
        monkeypatch.setattr(scan, "NEIGHBOURS", near)  # the graph in several passes
        for loops in ("internal", "literal"):
            _same(snapshot.step_errors(edges, own, ["topic"], m, mode="scan", self_loops=loops), snapshot.step_errors(edges, own, ["topic"], m, self_loops=loops), "topic", "user", "rank", "d", "loop", "a", "ahat")
        _same(snapshot.estimate(edges, own, ["topic"], m, mode="scan"), snapshot.estimate(edges, own, ["topic"], m), "topic", "n_members", "phi_est")
        _same(exact.steps(edges, own, ["topic"], "scan"), exact.steps(edges, own, ["topic"]), "topic", "user", "rank", "d", "loop", "a")


def test_exact_values_equal_the_hinted_joins(spark):
    edges, own = _odd(spark, 5)
    _same(exact.conductance(edges, own.filter("topic is not null"), ["topic"]), exact.conductance(edges, own.filter("topic is not null"), ["topic"], hint="merge"), "topic", "n_members", "n_out", "n_from", "phi_exact")


def test_several_sizes_in_one_scan(spark):
    edges, own = _odd(spark, 4)
    many = snapshot.over_sizes(edges, own, ["topic"], (16, 64))
    for m in (16, 64):
        _same(many.filter(F.col("m") == m), snapshot.rank_filter_conductance(edges, own, ["topic"], m), "topic", "n_members", "phi_exact", "phi_est")


def test_members_of_windows_are_not_broadcast_by_an_estimate(spark, sf):
    """The optimizer took 24 copies of each member for one, and broadcast them (driver memory at six times sf0.1)."""
    own = windows.hop_members(q.types(spark, sf))
    a, b = (x._jdf.queryExecution().optimizedPlan().stats().sizeInBytes() for x in (own, q.types(spark, sf)))
    assert int(str(a)) >= 12 * int(str(b))


def test_types_are_the_labels_without_keys(spark):
    e = spark.createDataFrame([(1, 1, "a", '{"k": 3}'), (2, 2, None, None), (3, 3, "k=9", None), (4, None, "", "{}")], "event_id long, user_id long, event_type string, props string").withColumn("ts", F.lit("2024-01-01").cast("timestamp_ntz"))
    _same(t.by_type(e), t.by_topic(t.as_activations(e), ""), "event_id", "ts", "user", "topic")


def test_positives_equal_the_probes(spark):
    """Pairs of a filter and a vertex filled the disk at six times sf0.1."""
    edges, own = _odd(spark, 6)
    v = own.select(F.col("user").alias("v")).distinct()
    for m in (7, 64):
        bits = snapshot.long_store(edges, m)
        found = snapshot.probe(bits, v, m).groupBy("u", "dir").agg(F.count(F.lit(1)).alias("n_positive"))
        _same(scan.positives(bits, v, m), found, "u", "dir", "n_positive")


def test_bytes_and_rates_follow_the_events(spark, sf):
    for name in ("a8_bytes", "f8_fp_rates"):
        assert "FileScan parquet" in q.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()


def test_universe_and_members_by_pairs_of_slots_equal_the_joins(spark, monkeypatch):
    """A row for every filter and vertex did not end at six times sf0.1 (universe) and sixty times (members)."""
    for seed, m, n_hashes, most in ((1, 64, 3, 1 << 21), (2, 7, 3, 50), (3, 100, 2, 1 << 21), (4, 30, 1, 90), (5, 129, 4, 1 << 21)):
        edges, own = _odd(spark, seed)
        store = stores.build_vertex_store(edges, m, n_hashes, loops=False)
        for mode in ("universe", "members"):
            for bits in (None, snapshot.bits_of(store)):
                monkeypatch.setattr(scan, "LONGEST", 1024)
                pairs = snapshot.overlaps(edges, own, ["topic"], m, n_hashes, mode=mode, bits=bits)
                assert "MapInArrow" in pairs._jdf.queryExecution().executedPlan().toString()
                monkeypatch.setattr(scan, "LONGEST", 0)
                _same(pairs, snapshot.overlaps(edges, own, ["topic"], m, n_hashes, mode=mode, bits=bits), "topic", "rank", "ahat")


def test_copies_of_events_are_not_taken_for_the_events(spark, sf):
    """As above, for the 24 windows that hold an event."""
    act = q.types(spark, sf)
    a, b = (x._jdf.queryExecution().optimizedPlan().stats().sizeInBytes() for x in (workloads.in_windows(act), act))
    assert int(str(a)) >= 12 * int(str(b))


def test_a_slot_with_many_rows_folds_in_few_steps(monkeypatch):
    """A step for every row of a slot did not end at sixty times sf0.1, where a slot has 140,000."""
    taken = []
    monkeypatch.setattr(triples, "union", lambda *a, _of=triples.union: taken.append(1) or _of(*a))
    n = 3000
    h, ones = np.arange(n) // 50, np.ones(n, np.int64)
    fresh = np.zeros(n, bool)
    fresh[0] = True
    first, added = triples._folded(triples.Shape(8), fresh, {"h": h, "change": ones, "inner": 0 * ones, "into": 0 * ones, "outof": ones})
    assert len(first) == 60 and added[1].tolist() == [3] + [0] * 59 and len(taken) == 110


def test_changes_of_epochs_are_not_broadcast_by_an_estimate(spark, sf):
    """All members of a window enter where an epoch starts; they were taken for one and broadcast."""
    plan = q.QUERIES["d10_triple_slide_refreshed"](spark, sf)._jdf.queryExecution().sparkPlan().toString()
    assert any("SortMergeJoin [user" in x for x in plan.splitlines())


def test_kinds_of_loops_in_one_scan(spark, sf):
    """Three scans laid down the neighbours three times (disk at sixty times sf0.1)."""
    edges, own = _odd(spark, 8)
    got = snapshot.over_loops(edges, own, ["topic"], 64)
    for kind, option in (("internal", "internal"), ("dropped", "drop"), ("literal", "literal")):
        want = snapshot.rank_filter_conductance(edges, own, ["topic"], 64, self_loops=option)
        _same(got.select("topic", "n_members", F.col(f"phi_{kind}").alias("phi_exact"), F.col(f"est_{kind}").alias("phi_est")), want, "topic", "n_members", "phi_exact", "phi_est")
    plan = q.QUERIES["m8_self_loops"](spark, sf)._jdf.queryExecution().sparkPlan().toString()
    assert plan.count("MapInArrow") == 1


def _odd_activity(spark, seed, n=400):
    draw = random.Random(seed)
    rows = [(i, draw.choice(["a", "b", None]), draw.choice([None, *range(50)]) if i % 9 == 0 else draw.randrange(50), None if i % 31 == 0 else draw.randrange(5 * 86400)) for i in range(n)]
    act = spark.createDataFrame(rows, "event_id long, topic string, user long, s long")
    return act.select("event_id", "topic", "user", F.timestamp_seconds(F.col("s") + 1_704_060_000).alias("ts"))


def test_windows_made_within_the_scan_equal_the_members(spark, monkeypatch):
    """A row for every member of a window, sorted and written, took most of the sweep's time at six times sf0.1."""
    for seed, near, hours in ((1, 8_000_000, 1 << 15), (2, 90, 40)):
        monkeypatch.setattr(scan, "NEIGHBOURS", near)  # the graph in several passes
        monkeypatch.setattr(scan, "HOURS", hours)
        edges, act = _odd(spark, seed)[0], _odd_activity(spark, seed)
        own = windows.rank_members(windows.hop_members(act), q.TW)
        got = snapshot.hourly_sizes(edges, windows.hours_of_spans(act), (16, 300, 40_000))
        _same(got, snapshot.over_sizes(edges, own, q.TW, (16, 300, 40_000)), *q.TW, "m", "n_members", "phi_exact", "phi_est")
        for m in (16, 300):
            _same(got.filter(F.col("m") == m), snapshot.rank_filter_conductance(edges, own, q.TW, m), *q.TW, "n_members", "phi_exact", "phi_est")


def test_sweeps_make_no_row_for_a_member_of_a_window(spark, sf, monkeypatch):
    """As above: neither sweep over all supported topics may spread members over windows before the scan."""

    def never(*_, **__):
        raise AssertionError("members of windows as rows")

    monkeypatch.setattr(windows, "hop_members", never)
    assert workloads.topic_sweep(spark, sf, (128, 10_000), support=5).count() > 0
    for name in ("a14_unstable", "a1_relative_error", "a2_error_by_bucket", "a3_trend_agreement", "w4_rhythm_sizes"):
        assert q.QUERIES[name](spark, sf).columns


def test_fold_in_shares_passes_and_pieces_equals_the_slide(spark, monkeypatch):
    """A row for every change and slot did not end at six times sf0.1. However slots are dealt out, values are the same,
    and they are those of the step on whole filters (``test_engine``)."""
    edges, act = _odd(spark, 9)[0], _odd_activity(spark, 9)
    for kind, every in (("clamp", 0), ("sticky", 7)):
        fold = lambda: triples.replay(edges, act, 40, on_saturate=kind, refresh_every=every)  # noqa: B023, E731
        want = fold().collect()
        with monkeypatch.context() as patch:
            for name, value in (("PARTS", 300), ("CHUNK", 50), ("CHANGES", 30), ("PER_SHARE", 60)):
                patch.setattr(triples, name, value)
            got = fold()
            plan = got._jdf.queryExecution().sparkPlan().toString()
            assert plan.count("MapInArrow") > 1 and sorted(got.collect()) == sorted(want) and len(want) > 200
        assert "slot" not in plan


def test_a_row_is_tested_once_for_all_windows(monkeypatch):
    """The hours of a span give every window's sums without a scan of each window's members, and slots are kept once a
    neighbour, not once an edge."""
    monkeypatch.setattr(scan, "_scan", lambda *_: pytest.fail("a scan of the members of each window"))
    monkeypatch.setattr(scan, "NEAR", 7)
    rng = random.Random(5)
    users, length, m = list(range(12)), 24, 16
    lists = [[rng.randrange(20) for _ in range(rng.randrange(9))] for _ in users]
    lists = [[v for v in vs if v != u] for u, vs in zip(users, lists, strict=True)]
    d, loop = np.array([rng.randrange(4) for _ in users]), np.array([u % 2 for u in users])
    near = scan._Near(np.array(users), d, loop, np.cumsum([0, *map(len, lists)]), np.array([v for vs in lists for v in vs], np.uint8))
    assert near.of(m, 3, 42).shape == (3, len({v for vs in lists for v in vs}))
    hours = sorted({(rng.choice("ab"), rng.randrange(14), rng.randrange(-23, 24)) for _ in range(60)})
    rows = [(t, u, h, h * 3600 * 10**6 + rng.randrange(3)) for t, u, h in hours]
    batch = pa.record_batch({"topic": [r[0] for r in rows], "span": [0] * len(rows), "user": [r[1] for r in rows], "start": [r[2] * 3600 for r in rows], "first": [r[3] for r in rows], "_pass": pa.array([0] * len(rows), pa.int32())})
    got = {(r["topic"], r["end"] // 3600): r for b in scan._run_hours(SimpleNamespace(value=near), 0, (m,), length, 3, 42)([batch]) for r in b.to_pylist()}
    slots = {v: set(scan.slot_rows(np.array([v]), m, 3, 42)[:, 0].tolist()) for v in range(20)}
    n = 0
    for topic in "ab":
        for end in range(length):
            came = {}
            for t, u, h, at in rows:
                if t == topic and end - length <= h < end:
                    came[u] = min(came.get(u, at), at)
            before, held, want = set(), set(), {"n_members": 0, "den": 0, "n": 0, "e_0": 0}
            for u in sorted(came, key=lambda u: (came[u], u)):
                mine = lists[u] if u < len(users) else []
                own = (int(d[u]), int(loop[u])) if u < len(users) else (0, 0)
                want["n_members"] += 1
                want["den"] += own[0]
                want["n"] += own[0] - own[1] - sum(v in before for v in mine)
                want["e_0"] += own[0] - own[1] - sum(slots[v] <= held for v in mine)
                before.add(u)
                held |= slots[u]
            assert bool(came) == ((topic, end) in got)
            if came:
                assert {k: got[topic, end][k] for k in want} == want
                n += 1
    assert n > 40


def test_filters_of_a_store_meet_sets_without_a_row_for_a_bit(spark, monkeypatch):
    """A row for every bit of every member of every window filled the disk at sixty times sf0.1."""
    edges, own = _odd(spark, 3)
    own = own.filter("topic is not null")
    store = stores.build_vertex_store(edges, 50, loops=False)
    bits, firsts = snapshot.bits_of(store), snapshot.first_ranks(own, ["topic"], 50)
    met = own.withColumnRenamed("user", "u").join(bits, "u").join(firsts, ["topic", "slot"], "left").groupBy("topic", "rank")
    x = lambda d: F.count_if((F.col("dir") == d) & (F.col("first") < F.col("rank")))
    held = own.select("topic", "rank").join(firsts, "topic").filter("first < rank").groupBy("topic", "rank").agg(F.count(F.lit(1)).alias("held"))
    want = met.agg(*(c for d in ("out", "in") for c in (F.count_if(F.col("dir") == d).alias(f"{d}_own"), x(d).alias(f"{d}_x")))).join(held, ["topic", "rank"], "left").fillna(0)
    for n_bits, near in ((16_000_000, 1 << 20), (200, 9)):
        monkeypatch.setattr(scan, "BITS", n_bits)
        monkeypatch.setattr(scan, "NEAR", near)
        _same(scan.common(bits, own, ["topic"], 50), want, "topic", "rank", "held", "out_own", "out_x", "in_own", "in_x")
    plan = snapshot.estimate(None, own, ["topic"], 50, mode="fill_log", store=store)._jdf.queryExecution().sparkPlan().toString()
    assert "MapInArrow" in plan and "slot" not in plan


def test_shuffle_files_of_timed_methods_go_with_their_query(spark, sf, monkeypatch):
    before, seen = spark.conf.get(workloads.FREED), []
    monkeypatch.setattr(workloads, "_method_times", lambda *_: seen.append(spark.conf.get(workloads.FREED)))
    workloads.method_times(spark, sf)
    assert seen == ["true"] and spark.conf.get(workloads.FREED) == before
