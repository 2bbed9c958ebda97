"""Experiment workloads on the given tables."""

from __future__ import annotations

import hashlib
import time
from array import array
from bisect import bisect_right
from collections.abc import Generator, Iterable, Iterator, Sequence
from contextlib import contextmanager

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch.functions import filters, measures
from cutwatch.functions.hashing import pair_id
from cutwatch.operators import exact, graph, snapshot, triples, windows
from cutwatch.sources import stores
from cutwatch.sources import tables as t
from cutwatch.sources.scratch import Scratch

TW = ["topic", "window_end"]
#: Whether a query's shuffle files go as soon as it ends.
FREED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def profile(spark: SparkSession, sf_dir: str, support: int = 100) -> DataFrame:
    """(metric, value): the figures that describe a data set."""
    edges = t.order_succession(spark, sf_dir)
    topics = t.by_topic(t.activations(spark, sf_dir), "k=").groupBy("topic").agg(F.count(F.lit(1)).alias("n"))
    one = lambda df, name, c: df.agg(c.cast("double").alias("value")).select(F.lit(name).alias("metric"), "value")
    users = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    return (
        one(users, "users", F.count(F.lit(1)))
        .union(one(edges, "average out-degree", F.count(F.lit(1)) / F.countDistinct("src")))
        .union(one(t.table(spark, sf_dir, "events"), "users with an event", F.countDistinct("user_id")))
        .union(one(topics, "topics", F.count(F.lit(1))))
        .union(one(topics, "events on topics", F.sum("n")))
        .union(one(topics, "topics with support", F.count_if(F.col("n") >= support)))
    )


def supported_topics(spark: SparkSession, sf_dir: str, support: int) -> DataFrame:
    """(topic, n) of the keys with at least ``support`` events."""
    return t.by_topic(t.activations(spark, sf_dir), "k=").groupBy("topic").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= support)


def rhythms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Activations of four topics of different rhythm: one peak, weekly, steady and small, weekdays only. The given
    events are even over time, so the rhythm is laid on by filters."""
    act = t.by_topic(t.activations(spark, sf_dir))
    pick = lambda name, topic, when=None: act.filter(F.col("topic") == topic).filter(F.lit(True) if when is None else when).withColumn("topic", F.lit(name))
    day = F.dayofweek("ts")
    return pick("peak", "signup", F.dayofmonth("ts") == 22).union(pick("weekly", "view", day == 6)).union(pick("steady", "k=7")).union(pick("weekdays", "click", day.between(2, 6)))


def rhythm_series(spark: SparkSession, sf_dir: str, m: int) -> DataFrame:
    return snapshot.hourly(t.order_succession(spark, sf_dir), rhythms(spark, sf_dir), m, mode="scan")


def bucket_sweep(edges: DataFrame, ranked: DataFrame, by: Sequence[str], ms: Sequence[int]) -> DataFrame:
    """(bucket, m, n, avg_rel_err) over filter sizes."""
    out = None
    for m in ms:
        one = measures.error_by_bucket(snapshot.rank_filter_conductance(edges, ranked, by, m)).withColumn("m", F.lit(m))
        out = one if out is None else out.unionByName(one)
    return out


def slide_series(spark: SparkSession, sf_dir: str, m: int, counter_bits: int = 2) -> DataFrame:
    """(topic, window_end, n_members, phi_exact, phi_est) of the rhythm topics, estimates from the window fold."""
    edges, act = t.order_succession(spark, sf_dir), rhythms(spark, sf_dir)
    est = triples.replay(edges, act, m, counter_bits=counter_bits)
    return exact.sliding(edges, act).select(*TW, "phi_exact").join(est, TW).select(*TW, "n_members", "phi_exact", "phi_est")


def supported(spark: SparkSession, sf_dir: str, support: int = 100) -> DataFrame:
    """Activations of the topics with at least ``support`` events; properties are read once."""
    act = Scratch(spark, "supported").save(t.by_topic(t.activations(spark, sf_dir), "k="), "activations")
    n = act.groupBy("topic").agg(F.count(F.lit(1)).alias("n"))
    return act.join(n.filter(F.col("n") >= support).select("topic"), "topic", "left_semi")


def topic_sweep(spark: SparkSession, sf_dir: str, ms: Sequence[int], support: int = 100) -> DataFrame:
    """(graph, bucket, m, n, avg_rel_err) over all hourly windows of all supported topics; the reply graph has lower
    values than the order graph, so lower buckets. A graph is scanned once for exact values and all sizes, and the
    windows are made within the scan."""
    scratch, out = Scratch(spark, "topic-sweep"), None
    own = scratch.save(windows.hours_of_spans(supported(spark, sf_dir, support)), "hours")
    for name, edges in (("orders", t.order_succession(spark, sf_dir)), ("reply", t.reply(spark, sf_dir))):
        edges = scratch.save(edges, name)
        both = scratch.save(snapshot.hourly_sizes(edges, own, ms).filter("phi_exact <> 0"), f"{name}-values")
        one = measures.error_by_bucket(both, by=["m"]).withColumn("graph", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out.select("graph", "bucket", "m", "n", "avg_rel_err")


def vertex_vs_edge(spark: SparkSession, sf_dir: str, ms: Sequence[int], support: int = 100) -> DataFrame:
    """(bucket, m, n, err_vertex, err_edge): mean relative errors of both methods by filter size, over all hourly
    windows of all supported topics. Exact values are computed once."""
    scratch, x, out = Scratch(spark, "vertex-edge"), F.col("phi_exact"), None
    edges = scratch.save(t.order_succession(spark, sf_dir), "edges")
    act = scratch.save(supported(spark, sf_dir, support), "activations")
    own = scratch.save(windows.hours_of_spans(act), "hours")
    known = scratch.save(snapshot.hourly_sizes(edges, own, ms).filter("phi_exact <> 0").select(*TW, "m", "phi_exact", F.col("phi_est").alias("v")), "values")
    moved = scratch.save(triples.changes(act), "changes")
    for m in ms:
        e = triples.replay(edges, act, m, moved=moved).select(*TW, F.col("phi_est").alias("e"))
        both = known.filter(F.col("m") == m).drop("m").join(e, TW)
        one = both.groupBy(measures.bucket(x).alias("bucket")).agg(F.count(F.lit(1)).alias("n"), F.avg(measures.relative_error(x, F.col("v"))).alias("err_vertex"), F.avg(measures.relative_error(x, F.col("e"))).alias("err_edge")).withColumn("m", F.lit(m))
        one = scratch.save(one, f"errors-{m}")
        out = one if out is None else out.unionByName(one)
    return out.select("bucket", "m", "n", "err_vertex", "err_edge")


def drawn_topics(spark: SparkSession, sf_dir: str, n: int = 10, seed: int = 1) -> DataFrame:
    """Activations of n topics drawn by a seeded hash that any engine has."""
    act = t.by_topic(t.activations(spark, sf_dir), "k=")
    drawn = act.select("topic").distinct().orderBy(F.md5(F.concat("topic", F.lit(f"/{seed}"))), "topic").limit(n)
    return Scratch(spark, "drawn").save(act.join(F.broadcast(drawn), "topic", "left_semi"), "activations")


def random_topics(spark: SparkSession, sf_dir: str, n: int = 10, m: int = 40_000, seed: int = 1) -> DataFrame:
    """(topic, window_end, method, n_members, n_events, phi, ops) of every hourly window of n drawn topics, by each
    method: 'exact per event' and 'vertex filter' update on every event, in ``event_series``, and end at the window's
    value; 'exact batch' counts once a window; 'exact sliding' and 'triple sliding' carry a set from window to window.

    ops are probes (``measures.op_counts``); a sliding method's are those of the members that enter or leave.
    """
    edges, act = t.order_succession(spark, sf_dir), drawn_topics(spark, sf_dir, n, seed)
    scratch = Scratch(spark, "random-topics")
    own, ops = scratch.save(windows.hop_members(act), "members"), scratch.save(drawn_ops(spark, sf_dir, n, m, seed), "ops")
    last = event_series(spark, sf_dir, n, m, seed).groupBy(*TW).agg(F.max_by(F.struct("phi_exact", "phi_est"), "rank").alias("p")).select(*TW, "p.*")
    last = scratch.save(last, "series")
    batch = exact.conductance(edges, own, TW)
    slid = exact.sliding(edges, act).select(*TW, F.col("phi_exact").alias("phi"))
    triple = triples.replay(edges, act, m).select(*TW, F.col("phi_est").alias("phi"))
    each = (
        ("exact per event", last.select(*TW, F.col("phi_exact").alias("phi")), F.col("exact_probes")),
        ("exact batch", batch.select(*TW, F.col("phi_exact").alias("phi")), F.col("batch_probes")),
        ("vertex filter", last.select(*TW, F.col("phi_est").alias("phi")), F.col("filter_probes")),
        ("exact sliding", slid, F.col("sliding_probes")),
        ("triple sliding", triple, F.col("triple_probes")),
    )
    out = None
    for name, phi, work in each:
        one = ops.withColumn("ops", work.cast("long")).join(phi, TW, "left").select(*TW, F.lit(name).alias("method"), "n_members", "n_events", "phi", "ops")
        out = one if out is None else out.unionByName(one)
    return out


def drawn_ops(spark: SparkSession, sf_dir: str, n: int, m: int, seed: int = 1) -> DataFrame:
    """``measures.op_counts`` of every hourly window of the drawn topics, and the probes of the sliding methods: the
    degrees of the members that enter or leave, and for the triple three passes over its filters."""
    act, degrees = drawn_topics(spark, sf_dir, n, seed), graph.degrees(t.order_succession(spark, sf_dir))
    spread = in_windows(act).groupBy(*TW).agg(F.count(F.lit(1)).alias("n_events"))
    ops = measures.op_counts(windows.hop_members(act).select(*TW, "user"), degrees, spread, TW, m)
    moved = windows.deltas(act).join(degrees, F.col("user") == F.col("v"), "left").groupBy(*TW).agg(F.sum(F.coalesce(F.col("out_deg") + F.col("in_deg"), F.lit(0))).alias("sliding_probes"))
    out = ops.join(moved, TW, "left").fillna(0, ["sliding_probes"])
    return out.withColumn("triple_probes", F.col("sliding_probes") * 3 + 3 * m)


def method_times(spark: SparkSession, sf_dir: str, n: int = 10, m: int = 40_000, seed: int = 1) -> list[tuple]:
    """(method, seconds, windows, seconds_per_window, events_per_second, speed_up): wall time of each method alone over
    all hourly windows of the drawn topics. Members, edges and stores are laid down before; events count once for every
    window that holds them; speed_up is against the exact update per event."""
    with freed_shuffles(spark):
        return _method_times(spark, sf_dir, n, m, seed)


@contextmanager
def freed_shuffles(spark: SparkSession) -> Iterator[None]:
    """Within, each query's shuffle files go when it ends; else they stay till the driver happens to collect its garbage,
    and the disk holds those of all methods that ran one after another."""
    before = spark.conf.get(FREED)
    spark.conf.set(FREED, "true")
    try:
        yield
    finally:
        spark.conf.set(FREED, before)


def _method_times(spark: SparkSession, sf_dir: str, n: int, m: int, seed: int) -> list[tuple]:
    scratch = Scratch(spark, "times")
    act, edges = drawn_topics(spark, sf_dir, n, seed), scratch.save(t.order_succession(spark, sf_dir), "edges")
    own = scratch.save(windows.rank_members(windows.hop_members(act), TW), "ranked")
    events = scratch.save(in_windows(act).join(own.select(*TW, "user", "rank"), [*TW, "user"]).select(*TW, "event_id", "ts", "rank"), "events")
    vertices = scratch.save(stores.build_vertex_store(edges, m, loops=False), "vertices")
    parts = scratch.save(stores.vertex_parts(edges, m), "parts")
    by_rank = W.partitionBy(*TW).orderBy("rank").rowsBetween(W.unboundedPreceding, 0)

    def per_event(series: DataFrame) -> DataFrame:
        at = W.partitionBy(*TW).orderBy("ts", "rank", "event_id").rowsBetween(W.unboundedPreceding, 0)
        return events.withColumn("rank", F.max("rank").over(at)).join(series, [*TW, "rank"])

    def scanned() -> DataFrame:
        s = snapshot.estimate_steps(edges, own, TW, m, mode="scan")
        return s.select(*TW, "rank", exact.ratio(F.sum("out").over(by_rank), F.sum("d").over(by_rank)).alias("phi_est"))

    methods = {
        "exact per event": lambda: per_event(exact.prefix_conductance(edges, own, TW, "scan").select(*TW, "rank", "phi_exact")),
        "vertex filter per event": lambda: per_event(scanned()),
        "exact batch": lambda: exact.conductance(edges, own, TW),
        "vertex filter, whole windows": lambda: snapshot.estimate(edges, own, TW, m, mode="scan"),
        "vertex store, whole windows": lambda: snapshot.estimate(None, own, TW, m, mode="fill_log", store=vertices),
        "exact sliding": lambda: exact.sliding(edges, act),
        "triple sliding, from the store": lambda: triples.replay(None, act, m, store=parts),
    }
    n_windows, n_events = own.select(*TW).distinct().count(), events.count()
    methods["exact batch"]().write.format("noop").mode("overwrite").save()  # compiles what all share
    took = {}
    for name, method in methods.items():
        began = time.perf_counter()
        method().write.format("noop").mode("overwrite").save()
        took[name] = time.perf_counter() - began
    return [(name, s, n_windows, s / max(n_windows, 1), n_events / s, took["exact per event"] / s) for name, s in took.items()]


def in_windows(act: DataFrame) -> DataFrame:
    """(topic, window_end, event_id, user, ts): every event in each of the 24 hourly windows that hold it. The copies are
    made by a join, as those of ``windows.hop_members``, so that no plan takes them for as many as the events."""
    spread = act.select("topic", "event_id", "user", "ts").crossJoin(F.broadcast(act.sparkSession.range(1, 25, 1, 1).toDF("k")))
    end = (F.unix_seconds(F.date_trunc("hour", "ts")) + 3600 * F.col("k")).cast("timestamp").cast("timestamp_ntz")
    return spread.select("topic", end.alias("window_end"), "event_id", "user", F.col("ts").cast("timestamp_ntz").alias("ts"))


def event_series(spark: SparkSession, sf_dir: str, n: int, m: int, seed: int = 1) -> DataFrame:
    """(topic, window_end, event_id, ts, rank, phi_exact, phi_est) after every event of every hourly window of the topics of
    ``drawn_topics``: the value of the prefix that ends with the user who came last."""
    edges, act = t.order_succession(spark, sf_dir), drawn_topics(spark, sf_dir, n, seed)
    scratch = Scratch(spark, "event-series")
    own = scratch.save(windows.rank_members(windows.hop_members(act), TW), "ranked")
    series = snapshot.prefix_conductance(edges, own, TW, m, mode="scan").select(*TW, "rank", "phi_exact", "phi_est")
    events = in_windows(act).join(own.select(*TW, "user", "rank"), [*TW, "user"])
    w = W.partitionBy(*TW).orderBy("ts", "rank", "event_id").rowsBetween(W.unboundedPreceding, 0)
    return events.withColumn("rank", F.max("rank").over(w)).join(series, [*TW, "rank"]).select(*TW, "event_id", "ts", "rank", "phi_exact", "phi_est")


def pseudo_topics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Activations under some thousand topics: type, key and a tenth of the users."""
    e = t.table(spark, sf_dir, "events")
    k = F.from_json("props", "k int")["k"].cast("string")
    topic = F.concat_ws("/", "event_type", k, (F.col("user_id") % 10).cast("string"))
    return e.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("user"), topic.alias("topic"))


def memory(spark: SparkSession, sf_dir: str, m: int) -> DataFrame:
    """(topics, vertex_bytes, triple_bytes): packed filters of all pseudo-topics at once."""
    n = pseudo_topics(spark, sf_dir).agg(F.countDistinct("topic").alias("topics"))
    return n.select("topics", measures.state_bytes(F.col("topics"), m, kind="vertex").alias("vertex_bytes"), measures.state_bytes(F.col("topics"), m).alias("triple_bytes"))


def built_memory(spark: SparkSession, sf_dir: str, m: int, counter_bits: int = 2) -> DataFrame:
    """(topics, vertex_bytes, triple_bytes): the filters of all pseudo-topics at once, built, packed and measured: the
    members of each, and its edges inside, into and out of the set."""
    edges, own = t.order_succession(spark, sf_dir), pseudo_topics(spark, sf_dir).select("topic", "user").distinct()
    own = Scratch(spark, "pseudo").save(own, "members")
    size = lambda f, bits: F.octet_length(filters.pack(f, m, bits)).cast("long")
    vertex = filters.build(own, ["topic"], "user", m).select("topic", size(F.col("f"), 1).alias("n"))
    ids = edges.select("src", "dst", pair_id("src", "dst").alias("e"))
    tail = own.select("topic", F.col("user").alias("src"), F.lit(True).alias("s"))
    head = own.select("topic", F.col("user").alias("dst"), F.lit(True).alias("d"))
    out = ids.join(tail, "src").join(head, ["topic", "dst"], "left")
    into = ids.join(head, "dst").join(tail, ["topic", "src"], "left_anti")
    sets = out.select("topic", F.when(F.col("d"), "inside").otherwise("out").alias("part"), "e").union(into.select("topic", F.lit("in").alias("part"), "e"))
    counts = filters.counting_build(sets, ["topic", "part"], "e", m, counter_bits=counter_bits)
    built = filters.as_map(counts, ["topic", "part"])
    every = own.select("topic").distinct().crossJoin(spark.createDataFrame([("inside",), ("in",), ("out",)], "part string"))
    none = F.map_from_arrays(F.array().cast("array<int>"), F.array().cast("array<int>"))
    triple = every.join(built, ["topic", "part"], "left").select(size(F.coalesce(F.col("f").cast("map<int,int>"), none), counter_bits).alias("n"))
    return vertex.agg(F.count(F.lit(1)).alias("topics"), F.sum("n").alias("vertex_bytes")).crossJoin(triple.agg(F.sum("n").alias("triple_bytes")))


def walk(size: int, run: int, starts: Sequence[int], seed: int = 1) -> Generator[int, Sequence[int], dict[int, int]]:
    """One walk over out-edges, until ``size`` distinct vertices are met: asks for the out-edges of a vertex by yielding
    it and is sent them, in order; returns vertex -> rank. ``starts`` are the vertices with out-edges, in order.

    A dead end, or 1,000 steps without a new vertex, goes on from a vertex met before; 2,000, from any. Draws are by
    hash, so they do not depend on how out-edges are looked up.
    """
    step, seen, idle = 0, {}, 0

    def draw(among: Sequence[int]) -> int:
        return among[int(hashlib.md5(f"{seed}/{size}/{run}/{step}".encode()).hexdigest()[:15], 16) % len(among)]

    at, met = draw(starts), []
    while len(seen) < min(size, len(starts)):
        idle = 0 if at not in seen else idle + 1
        if at not in seen:
            met.append(at)
            seen[at] = len(met)
        step += 1
        out = (yield at) if idle < 1000 else ()
        at = draw(out if out else met if idle < 2000 else starts)
    return seen


#: Edges of a part of the graph that walks get by broadcast; the driver holds one part at a time.
PART = 4_000_000


def random_walks(edges: DataFrame, sizes: Sequence[int], runs: int, seed: int = 1, max_edges: int = 64_000_000) -> DataFrame:
    """(size, run, user, rank): connected samples, the first ``size`` distinct vertices of a walk over out-edges.

    Walks run side by side. A graph of up to ``max_edges`` edges is broadcast in parts of about ``PART`` edges, as arrays
    of four bytes an edge where ids fit, and each walk is a task that looks up out-edges in all parts; a larger one
    stays where it is: the driver holds eight bytes a vertex and what its walks have met, and a join brings the out-edges
    of the vertices that they stand on, one join for all walks. Both give the same samples.
    """
    spark, scratch = edges.sparkSession, Scratch(edges.sparkSession, "random-walks")
    jobs, names = [(s, r) for s in sizes for r in range(runs)], "size int, run int, user long, rank int"
    adjacency = scratch.save(edges.groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("out")), "adjacency")
    if adjacency.agg(F.sum(F.size("out"))).first()[0] > max_edges:
        return scratch.save(spark.createDataFrame(_far_walks(adjacency, jobs, seed), names), "samples")
    head, parts = _broadcast_parts(adjacency)

    def near(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        (starts, ends, cuts), outs = head.value, [p.value for p in parts]

        def leads_to(v: int) -> list | tuple:
            k = int(np.searchsorted(starts, v))
            if k == len(starts) or starts[k] != v:
                return ()
            p = bisect_right(cuts, k) - 1
            base = ends[cuts[p]]
            return outs[p][ends[k] - base : ends[k + 1] - base].tolist()

        for pdf in batches:
            for size, run in zip(pdf["size"].tolist(), pdf["run"].tolist(), strict=True):
                one = walk(size, run, starts, seed)
                at = int(next(one))
                while True:
                    try:
                        at = int(one.send(leads_to(at)))
                    except StopIteration as end:
                        yield pd.DataFrame([(size, run, int(v), r) for v, r in end.value.items()], columns=["size", "run", "user", "rank"])
                        break

    walked = spark.createDataFrame(jobs, "size int, run int").repartition(max(1, len(jobs))).mapInPandas(near, names)
    samples = scratch.save(walked, "samples")
    for b in (head, *parts):  # nothing reads the graph again
        b.destroy()
    return samples


def _broadcast_parts(adjacency: DataFrame) -> tuple[Broadcast, list[Broadcast]]:
    """The vertices with out-edges in order, where the edges of each end and the vertices at which parts begin; and the
    ends of the edges of each part, vertex by vertex."""
    sc = adjacency.sparkSession.sparkContext
    got = adjacency.select("src", F.size("out").alias("n")).toArrow()
    starts, n = got.column("src").to_numpy(), got.column("n").to_numpy()
    order = np.argsort(starts)
    starts, ends = starts[order], np.append(0, np.cumsum(n[order].astype(np.int64)))
    cuts = [0, *(np.flatnonzero(np.diff(ends[:-1] // PART)) + 1).tolist()] if len(starts) else []
    parts = []
    for lo, hi in zip(cuts, [*cuts[1:], len(starts)], strict=True):
        got = adjacency.filter(F.col("src").between(int(starts[lo]), int(starts[hi - 1]))).toArrow()  # about PART edges
        src, out = got.column("src").to_numpy(), got.column("out").combine_chunks()
        del got
        out = out if isinstance(out, pa.Array) else pa.concat_arrays(out.chunks)
        size = pc.list_value_length(out).to_numpy(zero_copy_only=False)
        flat = out.flatten().to_numpy(zero_copy_only=False)
        del out
        if len(flat) and flat.min() >= 0:
            flat = flat.astype(np.min_scalar_type(int(flat.max())))
        order = np.argsort(src)
        begin, k = (np.cumsum(size, dtype=np.int64) - size)[order], size[order].astype(np.int64)
        at = np.repeat(begin - (np.cumsum(k) - k), k)
        at += np.arange(len(flat))
        parts.append(sc.broadcast(flat[at]))
        del flat, at  # before the next part comes
    return sc.broadcast((starts, ends, cuts)), parts


def _far_walks(adjacency: DataFrame, jobs: Sequence[tuple[int, int]], seed: int) -> list[tuple[int, int, int, int]]:
    spark = adjacency.sparkSession
    starts = array("q", (r.src for r in adjacency.select("src").orderBy("src").toLocalIterator()))
    known: dict[int, Sequence[int]] = {}
    going, rows = {j: (w := walk(*j, starts, seed), next(w)) for j in jobs}, []
    while going:
        asked = {at for _, at in going.values()} - known.keys()
        there = adjacency.join(F.broadcast(spark.createDataFrame([(v,) for v in asked], "src long")), "src").collect() if asked else []
        known |= dict.fromkeys(asked, ()) | {r.src: list(r.out) for r in there}  # of vertices that a walk stands on
        for job, (one, at) in list(going.items()):
            try:
                while at in known:
                    at = one.send(known[at])
                going[job] = (one, at)
            except StopIteration as end:
                del going[job]
                rows += [(*job, v, r) for v, r in end.value.items()]
    return rows


def walk_steps(edges: DataFrame, starts: DataFrame, n_steps: int, seed: int = 1, every: int = 10) -> DataFrame:
    """(walk, step, v): walks (walk, v) moved n_steps by joins; the next edge is drawn by hash, so any task that runs
    again draws the same. State goes to the shared folder every ``every`` steps."""
    scratch = Scratch(edges.sparkSession, "walks")
    nth = F.row_number().over(W.partitionBy("src").orderBy("dst")) - 1
    out = edges.withColumn("nth", nth).withColumn("d", F.count(F.lit(1)).over(W.partitionBy("src")))
    out = scratch.save(out, "edges")
    degree = out.select("src", "d").distinct()
    at = path = starts.select("walk", F.lit(0).alias("step"), "v")
    for s in range(1, n_steps + 1):
        drawn = at.join(degree, at.v == degree.src).withColumn("nth", F.pmod(F.xxhash64("walk", "v", F.lit(s), F.lit(seed)), F.col("d")))
        at = drawn.select("walk", "src", "nth").join(out.drop("d"), ["src", "nth"]).select("walk", F.lit(s).alias("step"), F.col("dst").alias("v"))
        path = path.union(at)
        if s % every == 0:
            at, path = scratch.save(at, f"at-{s}"), scratch.save(path, f"path-{s}")
    return path


def walk_accuracy(spark: SparkSession, sf_dir: str, sizes: Sequence[int], runs: int, ms: Sequence[int]) -> DataFrame:
    """(size, m, n_runs, phi_exact, phi_est, rel_err, low, high): means over walk samples of the basket graph, and the
    least and largest error of a sample."""
    scratch = Scratch(spark, "walk")
    edges = scratch.save(t.basket(spark, sf_dir), "edges")
    own = random_walks(edges, sizes, runs)
    out = snapshot.over_sizes(edges, own, ["size", "run"], ms)
    each = scratch.save(out.withColumn("rel_err", measures.relative_error(F.col("phi_exact"), F.col("phi_est"))), "errors")
    spread = measures.samples(each, ["size", "m"]).withColumnsRenamed({"n": "n_runs", "mean": "rel_err"})
    return each.groupBy("size", "m").agg(F.avg("phi_exact").alias("phi_exact"), F.avg("phi_est").alias("phi_est")).join(spread, ["size", "m"])


def order_ablation(spark: SparkSession, sf_dir: str, orders: Sequence[str], ms: Sequence[int]) -> DataFrame:
    """(order, brand, m, n_members, phi_exact, phi_est, n_steps, n_pathological, rate): the brands of the part graph,
    scanned in each order."""
    edges, by, scratch = t.basket(spark, sf_dir), ["order", "brand"], Scratch(spark, "orders")
    own = t.table(spark, sf_dir, "part").select(F.col("p_brand").alias("brand"), F.col("p_partkey").alias("user"), F.lit(None).cast("timestamp_ntz").alias("first_ts"))
    degrees, ranked, out = graph.degrees(edges), None, None
    for order in orders:
        one = windows.rank_members(own, ["brand"], order, degrees).select(F.lit(order).alias("order"), "brand", "user", "rank")
        ranked = one if ranked is None else ranked.union(one)
    ranked = scratch.save(ranked, "ranked")
    for m in ms:
        steps = scratch.save(snapshot.prefix_conductance(edges, ranked, by, m), f"steps-{m}")
        whole = steps.groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"), F.max_by("phi_exact", "rank").alias("phi_exact"), F.max_by("phi_est", "rank").alias("phi_est"))
        one = whole.join(measures.pathology(steps, by, by), by, "left").withColumn("m", F.lit(m))
        out = one if out is None else out.unionByName(one)
    return out.withColumn("rate", F.try_divide("n_pathological", "n_steps")).select(*by, "m", "n_members", "phi_exact", "phi_est", "n_steps", "n_pathological", "rate")


def over_seeds(edges: DataFrame, ranked: DataFrame, by: Sequence[str], m: int, seeds: Iterable[int]) -> DataFrame:
    """(by, n_seeds, mean_est, phi_exact, bound) over hash seeds; exact values and degrees are computed once."""
    scratch, out = Scratch(edges.sparkSession, "seeds"), None
    edges, ranked = scratch.save(edges, "edges"), scratch.save(ranked, "ranked")
    for seed in seeds:
        one = scratch.save(snapshot.estimate(edges, ranked, by, m, seed=seed), f"seed-{seed}")
        out = one if out is None else out.union(one)
    means = out.groupBy(*by).agg(F.count(F.lit(1)).alias("n_seeds"), F.avg("phi_est").alias("mean_est"))
    whole = exact.conductance(edges, ranked, by).filter("phi_exact is not null").join(means, list(by)).withColumnRenamed("mean_est", "phi_est")
    bound = measures.lower_bound(whole, measures.flux(ranked, graph.degrees(edges), by), by, m)
    return bound.join(means, list(by)).select(*by, "n_seeds", "mean_est", "phi_exact", "bound")


def rhythm_sizes(spark: SparkSession, sf_dir: str, ms: Sequence[int]) -> DataFrame:
    """(graph, m, topic, window_end, n_members, phi_exact, phi_est) of the rhythm topics on two graphs."""
    scratch, out = Scratch(spark, "rhythms"), None
    own = scratch.save(windows.hours_of_spans(rhythms(spark, sf_dir)), "hours")
    for name, edges in (("orders", t.order_succession(spark, sf_dir)), ("reply", t.reply(spark, sf_dir))):
        edges = scratch.save(edges, name)
        one = scratch.save(snapshot.hourly_sizes(edges, own, ms).select(F.lit(name).alias("graph"), "m", *TW, "n_members", "phi_exact", "phi_est"), f"{name}-values")
        out = one if out is None else out.union(one)
    return out
