"""Approximate conductance of ranked sets from one running Bloom filter, without iteration.

The running filter matters only through the rank at which each slot is first set. A vertex tests positive before step
r exactly if all its slots were set by ranks below r, so its *apparent rank*, the largest first rank over its slots,
stands for its true rank; a join and a maximum replace the scan of the set.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch.functions import filters
from cutwatch.functions.hashing import slots
from cutwatch.operators import exact, scan, windows
from cutwatch.sources.scratch import Scratch

MODES = ("adjacency", "universe", "members", "fill_log", "fill_linear", "inclusion", "scan")


def first_ranks(ranked: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """(by, slot, first): the rank at which a slot of the running filter is set."""
    each = ranked.select(*by, "rank", F.explode(slots("user", m, n_hashes, seed)).alias("slot"))
    return each.groupBy(*by, "slot").agg(F.min("rank").alias("first"))


def neighbour_rows(edges: DataFrame, ranked: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """(by, rank, v, _s0, _s1, ...): one row for every edge between a member and another vertex, per member end, with
    v's slots. They are computed once an edge, not once an edge and set."""
    real = edges.filter("src <> dst")
    ends = real.select(F.col("src").alias("user"), F.col("dst").alias("v")).union(real.select(F.col("dst").alias("user"), F.col("src").alias("v")))
    ends = ends.withColumn("_own", slots("v", m, n_hashes, seed)).select("user", "v", *[F.get("_own", F.lit(i)).alias(f"_s{i}") for i in range(n_hashes)])
    return ranked.select(*by, "user", "rank").join(ends, "user").drop("user")


def apparent_rank(candidates: DataFrame, firsts: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """``candidates`` (by, v and any other columns) whose slots all get set, with ``rhat``. Slots are tested one after
    another: all candidates meet the filters by their first slot, and only those that pass go on to the next. Slots
    that come with the candidates, as ``neighbour_rows`` gives them, are taken from there."""
    out, keys = candidates, [*by, "_slot"]
    given = "_s0" in candidates.columns
    nth = lambda i: F.col(f"_s{i}") if given else F.get(slots("v", m, n_hashes, seed), F.lit(i))
    for i in range(n_hashes):
        known = firsts.select(*by, F.col("slot").alias("_slot"), F.col("first").alias(f"_f{i}"))
        out = out.withColumn("_slot", nth(i)).join(known, keys, "left" if i else "inner")
        out = out.filter(F.col("_slot").isNull() | F.col(f"_f{i}").isNotNull()) if i else out  # an id may have fewer slots
    firsts_ = [F.col(f"_f{i}") for i in range(n_hashes)]
    return out.withColumn("rhat", F.greatest(*firsts_) if n_hashes > 1 else firsts_[0]).select(*candidates.columns, "rhat")


def overlaps(edges: DataFrame, ranked: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42, mode: str = "adjacency", max_universe: int = 100_000, bits: DataFrame | None = None) -> DataFrame:
    """(by, rank, ahat): the estimated edges between a member and the members before it, in one of six ways. 'scan' is
    'adjacency' in arrays (``operators.scan``), where sets and edges are many: no row is made for an edge in a set. 'universe'
    tests every vertex against every set: by pairs of slots (``scan.before``), or where the filter is longer than
    ``scan.LONGEST`` one by one, in blocks of about ``max_universe`` vertices. ``bits`` are those of a store
    (``stores.bits_of``); every mode but those two works from them alone, without ``edges``."""
    if mode not in MODES or mode in ("adjacency", "scan") and bits is not None:
        raise ValueError(f"unknown mode {mode}" if mode not in MODES else f"{mode} reads edges, not a store")
    if mode == "scan":
        return scan.steps(edges, ranked, by, [m], n_hashes, seed, exact=False).filter("ahat_0 > 0").select(*by, "rank", F.col("ahat_0").cast("double").alias("ahat"))
    if mode == "adjacency":
        seen = apparent_rank(neighbour_rows(edges, ranked, by, m, n_hashes, seed), first_ranks(ranked, by, m, n_hashes, seed), by, m, n_hashes, seed)
        return seen.filter("rhat < rank").groupBy(*by, "rank").agg(F.count(F.lit(1)).cast("double").alias("ahat"))

    everyone = edges.select(F.explode(F.array("src", "dst")).alias("v")) if bits is None else bits.select(F.col("u").alias("v"))
    bits = long_store(edges.filter("src <> dst"), m, n_hashes, seed) if bits is None else bits
    if mode in ("universe", "members") and m <= scan.LONGEST:
        return scan.before(bits, ranked, by, m, n_hashes, seed, everyone.distinct() if mode == "universe" else None)
    if mode == "universe":
        scratch, everyone = Scratch(ranked.sparkSession, "universe"), everyone.distinct()
        n_blocks = max(1, math.ceil(everyone.count() / max_universe))
        sets, firsts, out = ranked.select(*by).distinct(), first_ranks(ranked, by, m, n_hashes, seed), None
        everyone = scratch.save(everyone, "everyone") if n_blocks > 1 else everyone
        for block in range(n_blocks):
            some = everyone.filter(F.pmod(F.xxhash64("v"), F.lit(n_blocks)) == block) if n_blocks > 1 else everyone
            probes = probe(bits, some, m, n_hashes, seed)  # (u, dir, v): v tests positive in u's filter
            seen = apparent_rank(sets.join(F.broadcast(some), F.lit(True)), firsts, by, m, n_hashes, seed)
            met = ranked.select(*by, "user", "rank").join(probes, F.col("user") == F.col("u")).join(seen, [*by, "v"])
            one = met.filter((F.col("rhat") < F.col("rank")) & (F.col("v") != F.col("user"))).groupBy(*by, "rank").agg(F.count(F.lit(1)).cast("double").alias("ahat"))
            one = scratch.save(one, f"block-{block}") if n_blocks > 1 else one
            out = one if out is None else out.union(one)
        return out.groupBy(*by, "rank").agg(F.sum("ahat").alias("ahat")) if n_blocks > 1 else out
    if mode == "members":
        users = ranked.select(F.col("user").alias("v")).distinct()
        probes = probe(bits.join(users.withColumnRenamed("v", "u"), "u", "left_semi"), users, m, n_hashes, seed)
        a = ranked.select(*by, F.col("user").alias("u"), "rank")
        b = ranked.select(*by, F.col("user").alias("v"), F.col("rank").alias("before"))
        met = a.join(probes, "u").join(b, [*by, "v"]).filter("before < rank")
        return met.groupBy(*by, "rank").agg(F.count(F.lit(1)).cast("double").alias("ahat"))

    # the bits of a member's filters that the running filter holds before its step, per direction, in arrays
    met, n = scan.common(bits, ranked, by, m, n_hashes, seed), lambda x: filters.estimate(x, m, n_hashes, "fill_linear" if mode == "fill_linear" else "fill_log")
    if mode == "inclusion":
        n_held, side = n(F.col("held")), lambda own, x: n_held + n(F.col(own)) - n(F.col("held") + F.col(own) - F.col(x))
    else:
        side = lambda own, x: n(F.col(x))
    each = (F.when(F.col(f"{d}_own") > 0, side(f"{d}_own", f"{d}_x")).otherwise(0.0) for d in ("in", "out"))
    return met.select(*by, "rank", sum(each, F.lit(0.0)).alias("ahat"))


def long_store(edges: DataFrame, m: int, n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """(u, dir, slot): the set bits of every vertex's out- and in-filter."""
    out = edges.select(F.col("src").alias("u"), F.lit("out").alias("dir"), F.col("dst").alias("e"))
    into = edges.select(F.col("dst").alias("u"), F.lit("in").alias("dir"), F.col("src").alias("e"))
    return out.union(into).select("u", "dir", F.explode(slots("e", m, n_hashes, seed)).alias("slot")).distinct()


def bits_of(store: DataFrame) -> DataFrame:
    """(u, dir, slot): the set bits of a vertex store, the form that the estimators join."""
    sides = F.explode(F.array(F.struct(F.lit("in").alias("dir"), F.col("in_f").alias("f")), F.struct(F.lit("out").alias("dir"), F.col("out_f").alias("f")))).alias("s")
    return store.select(F.col("v").alias("u"), sides).select("u", "s.dir", F.explode("s.f").alias("slot"))


def probe(bits: DataFrame, vertices: DataFrame, m: int, n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """(u, dir, v): vertices v that test positive in u's filter."""
    own = slots("v", m, n_hashes, seed)
    each = vertices.select("v", F.size(own).alias("want"), F.explode(own).alias("slot"))
    return each.join(bits, "slot").groupBy("u", "dir", "v", "want").agg(F.count(F.lit(1)).alias("got")).filter("got = want").select("u", "dir", "v")


def step_errors(edges: DataFrame, ranked: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42, mode: str = "adjacency", self_loops: str = "internal") -> DataFrame:
    """(by, user, rank, d, loop, a, ahat, delta): exact and estimated edges that turn internal at a member's step.

    ``self_loops``: 'internal' counts a loop as inside, 'drop' ignores loops, 'literal' counts it as leaving, because
    a vertex enters the filter after its own test.
    """
    edges = edges.filter("src <> dst") if self_loops == "drop" else edges
    if mode == "scan":
        s = scan.steps(edges, ranked, by, [m], n_hashes, seed).withColumn("ahat", F.col("ahat_0").cast("double"))
    else:
        s = exact.steps(edges, ranked, by).join(overlaps(edges, ranked, by, m, n_hashes, seed, mode), [*by, "rank"], "left")
        s = s.withColumn("ahat", F.coalesce("ahat", F.lit(0.0)))
    s = s.withColumn("loop", F.lit(0).cast("long")) if self_loops == "literal" else s
    return s.select(*by, "user", "rank", "d", "loop", "a", "ahat", (F.col("ahat") - F.col("a")).alias("delta"))


def prefix_conductance(edges: DataFrame, ranked: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42, mode: str = "adjacency", self_loops: str = "internal") -> DataFrame:
    """``step_errors`` and n_from, phi_exact, phi_est after each member in rank order."""
    w = W.partitionBy(*by).orderBy("rank").rowsBetween(W.unboundedPreceding, 0)
    s = step_errors(edges, ranked, by, m, n_hashes, seed, mode, self_loops)
    run = lambda c: F.sum(c).over(w)
    s = s.withColumn("n_from", run(F.col("d"))).withColumn("n_out", run(F.col("d") - F.col("loop") - F.col("a"))).withColumn("e_out", run(F.col("d") - F.col("loop") - F.col("ahat")))
    return s.withColumn("phi_exact", exact.ratio(F.col("n_out"), F.col("n_from"))).withColumn("phi_est", exact.ratio(F.col("e_out"), F.col("n_from"))).drop("n_out", "e_out")


def rank_filter_conductance(edges: DataFrame, ranked: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42, mode: str = "adjacency", self_loops: str = "internal") -> DataFrame:
    """(by, n_members, phi_exact, phi_est, phi_clamped) of whole sets."""
    s = step_errors(edges, ranked, by, m, n_hashes, seed, mode, self_loops)
    total = lambda c: F.sum(F.col("d") - F.col("loop") - F.col(c))
    out = s.groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"), F.sum("d").alias("den"), total("a").alias("n"), total("ahat").alias("e"))
    phi = lambda c: exact.ratio(F.col(c), F.col("den"))
    return out.select(*by, "n_members", phi("n").alias("phi_exact"), phi("e").alias("phi_est"), F.greatest(phi("e"), F.when(F.col("den") > 0, 0.0)).alias("phi_clamped"))


def over_sizes(edges: DataFrame, ranked: DataFrame, by: Sequence[str], ms: Sequence[int], n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """(by, m, n_members, phi_exact, phi_est): ``rank_filter_conductance`` for filters of several sizes, in one scan."""
    net = lambda c: F.sum(F.col("d") - F.col("loop") - F.col(c))
    sums = scan.steps(edges, ranked, by, ms, n_hashes, seed).groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"), F.sum("d").alias("den"), net("a").alias("n"), *(net(f"ahat_{i}").alias(f"e_{i}") for i in range(len(ms))))
    each = F.explode(F.array(*(F.struct(F.lit(m).alias("m"), F.col(f"e_{i}").alias("e")) for i, m in enumerate(ms)))).alias("x")
    phi = lambda c: exact.ratio(F.col(c), F.col("den"))
    return sums.select(*by, "n_members", "den", "n", each).select(*by, "x.m", "n_members", phi("n").alias("phi_exact"), phi("x.e").alias("phi_est"))


def hourly_sizes(edges: DataFrame, hours: DataFrame, ms: Sequence[int], length: int = 24, n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """``over_sizes`` of every topic in every hourly window, by order of arrival; the windows are made within the scan, from
    ``windows.hours_of_spans``."""
    by = ["topic", "window_end"]
    sums = scan.hourly(edges, hours, ms, length, n_hashes, seed)
    each = F.explode(F.array(*(F.struct(F.lit(m).alias("m"), F.col(f"e_{i}").alias("e")) for i, m in enumerate(ms)))).alias("x")
    phi = lambda c: exact.ratio(F.col(c), F.col("den"))
    return sums.select(*by, "n_members", "den", "n", each).select(*by, "x.m", "n_members", phi("n").alias("phi_exact"), phi("x.e").alias("phi_est"))


def over_loops(edges: DataFrame, ranked: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """(by, n_members, phi_internal, est_internal, phi_dropped, ...): ``rank_filter_conductance`` with each kind of
    ``self_loops``, in one scan; a loop is no neighbour, so the kinds differ in degrees alone."""
    s = scan.steps(edges, ranked, by, [m], n_hashes, seed)
    sums = s.groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"), *(F.sum(c).alias(c) for c in ("d", "loop", "a", "ahat_0")))
    d, loop = F.col("d"), F.col("loop")
    kinds = {"internal": (d - loop, d), "dropped": (d - loop, d - loop), "literal": (d, d)}
    each = ((name, kind, exact.ratio(out - F.col(c), den)) for kind, (out, den) in kinds.items() for name, c in (("phi", "a"), ("est", "ahat_0")))
    return sums.select(*by, "n_members", *(value.alias(f"{name}_{kind}") for name, kind, value in each))


def _own_degrees(edges: DataFrame | None, store: DataFrame | None) -> DataFrame:
    """(user, d, loop) of the vertices with out-edges."""
    if store is not None:
        return store.select(F.col("v").alias("user"), F.col("out_deg").alias("d"), "loop")
    return edges.groupBy(F.col("src").alias("user")).agg(F.count(F.lit(1)).alias("d"), F.max((F.col("src") == F.col("dst")).cast("int")).alias("loop"))


def estimate_steps(edges: DataFrame | None, ranked: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42, mode: str = "adjacency", store: DataFrame | None = None) -> DataFrame:
    """(by, rank, d, out): out-degree of each member, and its estimated net edges out of the set at its step; nothing
    exact is computed beside it. With ``store`` (``stores.build_vertex_store`` with ``loops=False``, or one read back)
    filters and degrees replace the edges."""
    if mode == "scan" and store is None:  # what the scan knows of a member needs no join
        s = scan.steps(edges, ranked, by, [m], n_hashes, seed, exact=False)
        return s.select(*by, "rank", "d", (F.col("d") - F.col("loop") - F.col("ahat_0").cast("double")).alias("out"))
    bits = bits_of(store) if store is not None else None
    near = overlaps(edges, ranked, by, m, n_hashes, seed, mode, bits=bits)
    s = ranked.select(*by, "user", "rank").join(_own_degrees(edges, store), "user", "left").join(near, [*by, "rank"], "left")
    zero = lambda c: F.coalesce(c, F.lit(0))
    return s.select(*by, "rank", zero("d").cast("long").alias("d"), (zero("d") - zero("loop") - F.coalesce("ahat", F.lit(0.0))).alias("out"))


def estimate(edges: DataFrame | None, ranked: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42, mode: str = "adjacency", store: DataFrame | None = None) -> DataFrame:
    """(by, n_members, phi_est) of whole sets, as ``rank_filter_conductance`` gives, without the exact value. Sums go
    straight to the set; none are kept by step."""
    bits = bits_of(store) if store is not None else None
    if mode == "scan" and store is None:
        s = scan.steps(edges, ranked, by, [m], n_hashes, seed, exact=False).groupBy(*by)
        s = s.agg(F.count(F.lit(1)).alias("n_members"), F.sum("d").alias("d"), F.sum(F.col("d") - F.col("loop") - F.col("ahat_0")).alias("out"))
        return s.select(*by, "n_members", exact.ratio(F.col("out"), F.col("d")).alias("phi_est"))
    if mode == "adjacency" and store is None:
        seen = apparent_rank(neighbour_rows(edges, ranked, by, m, n_hashes, seed), first_ranks(ranked, by, m, n_hashes, seed), by, m, n_hashes, seed)
        near = seen.filter("rhat < rank").groupBy(*by).agg(F.count(F.lit(1)).alias("ahat"))
    else:
        near = overlaps(edges, ranked, by, m, n_hashes, seed, mode, bits=bits).groupBy(*by).agg(F.sum("ahat").alias("ahat"))
    own = ranked.select(*by, "user").join(_own_degrees(edges, store), "user", "left")
    zero = lambda c: F.coalesce(F.sum(c), F.lit(0)).alias(c)
    sums = own.groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"), zero("d"), zero("loop"))
    out = F.col("d") - F.col("loop") - F.coalesce("ahat", F.lit(0))
    return sums.join(near, list(by), "left").select(*by, "n_members", exact.ratio(out, F.col("d")).alias("phi_est"))


def per_event(edges: DataFrame, act: DataFrame, m: int, length: str = "24 hours", seen: str = "exact", n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """(topic, window_end, event_id, ts, phi_exact, phi_est) after every event, in tumbling windows.

    ``seen='filter'`` asks the running filter whether a user is new, so one whose slots are all set by others is
    dropped without notice; 'exact' asks the member list.
    """
    by = ["topic", "window_end"]
    own = windows.rank_members(windows.members(act, "tumbling", length), by)
    if seen == "filter":
        shown = apparent_rank(own.select(*by, F.col("user").alias("v")), first_ranks(own, by, m, n_hashes, seed), by, m, n_hashes, seed)
        own = own.join(shown.withColumnRenamed("v", "user"), [*by, "user"]).filter("rhat >= rank").drop("rhat", "rank")
        own = windows.rank_members(own, by)
    series = prefix_conductance(edges, own, by, m, n_hashes, seed).join(own.select(*by, "user", "first_ts"), [*by, "user"])
    one = series.select(*by, F.col("first_ts").alias("ts"), F.col("rank").alias("nth"), F.lit(None).cast("long").alias("event_id"), F.struct("phi_exact", "phi_est").alias("p"))
    events = act.select("topic", F.window("ts", length)["end"].cast("timestamp_ntz").alias("window_end"), "event_id", F.col("ts").cast("timestamp_ntz").alias("ts"))
    all_ = one.unionByName(events.withColumn("nth", F.lit(None).cast("int")).withColumn("p", F.lit(None).cast("struct<phi_exact:double,phi_est:double>")))
    w = W.partitionBy(*by).orderBy("ts", F.col("event_id").isNotNull(), "nth", "event_id").rowsBetween(W.unboundedPreceding, 0)
    return all_.withColumn("k", F.last("p", ignorenulls=True).over(w)).filter("event_id is not null").select(*by, "event_id", "ts", "k.phi_exact", "k.phi_est")


def hourly(edges: DataFrame, act: DataFrame, m: int, length: str = "24 hours", step: str = "1 hour", mode: str = "adjacency", order: str = "arrival", degrees: DataFrame | None = None) -> DataFrame:
    """Both values of every topic in every hopping window, each window from scratch."""
    by = ["topic", "window_end"]
    return rank_filter_conductance(edges, windows.rank_members(windows.hop_members(act, length, step), by, order, degrees), by, m, mode=mode)
