"""Exact conductance: the share of edges starting in a set that end outside it."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch.operators import scan, windows


def ratio(num, den):
    """num / den, null where nothing starts inside."""
    return F.when(den > 0, num / den)


def conductance(edges: DataFrame, members: DataFrame, by: Sequence[str], hint: str | None = None) -> DataFrame:
    """(by, n_members, n_out, n_from, phi_exact). ``hint`` picks how membership is tested: 'broadcast' (a hash set on
    every task, for member tables of a size the caller knows), 'merge' (ordered), None (arrays, in ``scan``)."""
    if hint is None:
        each = scan.steps(edges, members.select(*by, "user").distinct(), by)
        sums = each.groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"), F.sum(F.col("d") - F.col("loop") - F.col("a")).alias("n_out"), F.sum("d").alias("n_from"))
        return sums.withColumn("phi_exact", ratio(F.col("n_out"), F.col("n_from")))
    inside = members.select(*by, F.col("user").alias("dst")).distinct().withColumn("_in", F.lit(1))
    inside = inside.hint(hint) if hint else inside
    users = members.select(*by, F.col("user").alias("src")).distinct()
    counted = users.groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"))
    out = users.join(edges, "src").join(inside, [*by, "dst"], "left")
    sums = out.groupBy(*by).agg(F.sum(F.when(F.col("_in").isNull(), 1).otherwise(0)).alias("n_out"), F.count(F.lit(1)).alias("n_from"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return counted.join(sums, list(by), "left").select(*by, "n_members", zero("n_out"), zero("n_from"), ratio(F.col("n_out"), F.col("n_from")).alias("phi_exact"))


def internal_edges(edges: DataFrame, ranked: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, rank): one row for every edge between two different members, at the rank at which it becomes internal."""
    a = ranked.select(*by, F.col("user").alias("src"), F.col("rank").alias("r_src"))
    b = ranked.select(*by, F.col("user").alias("dst"), F.col("rank").alias("r_dst"))
    met = a.join(edges.filter("src <> dst"), "src").join(b, [*by, "dst"])
    return met.select(*by, F.greatest("r_src", "r_dst").alias("rank"))


def steps(edges: DataFrame, ranked: DataFrame, by: Sequence[str], how: str = "joins") -> DataFrame:
    """(by, user, rank, d, loop, a): out-degree, 1 with a self-loop, and edges that turn internal at that step; by
    'joins', or by 'scan' in arrays, for members and edges that meet in more rows than a join should make."""
    if how == "scan":
        return scan.steps(edges, ranked, by)
    out = edges.groupBy(F.col("src").alias("user")).agg(F.count(F.lit(1)).alias("d"), F.max((F.col("src") == F.col("dst")).cast("int")).alias("loop"))
    a = internal_edges(edges, ranked, by).groupBy(*by, "rank").agg(F.count(F.lit(1)).alias("a"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return ranked.join(out, "user", "left").join(a, [*by, "rank"], "left").select(*by, "user", "rank", zero("d"), zero("loop"), zero("a"))


def prefix_conductance(edges: DataFrame, ranked: DataFrame, by: Sequence[str], how: str = "joins") -> DataFrame:
    """(by, user, rank, n_out, n_from, phi_exact) after each member in rank order."""
    w = W.partitionBy(*by).orderBy("rank").rowsBetween(W.unboundedPreceding, 0)
    s = steps(edges, ranked, by, how).withColumn("n_from", F.sum("d").over(w)).withColumn("n_out", F.sum(F.col("d") - F.col("a") - F.col("loop")).over(w))
    return s.select(*by, "user", "rank", "n_out", "n_from", ratio(F.col("n_out"), F.col("n_from")).alias("phi_exact"))


def per_event(edges: DataFrame, act: DataFrame, length: str = "24 hours") -> DataFrame:
    """(topic, window_end, event_id, ts, phi_exact): the value after every event, in tumbling windows. Only a user's
    first event changes the set; later ones repeat the last value."""
    by = ["topic", "window_end"]
    own = windows.rank_members(windows.members(act, "tumbling", length), by)
    series = prefix_conductance(edges, own, by).join(own.select(*by, "user", "first_ts"), [*by, "user"]).select(*by, "rank", "first_ts", "phi_exact")
    events = act.select("topic", F.window("ts", length)["end"].cast("timestamp_ntz").alias("window_end"), "event_id", F.col("ts").cast("timestamp_ntz").alias("ts"))
    one = series.select(*by, F.col("first_ts").alias("ts"), F.col("rank").alias("nth"), F.lit(None).cast("long").alias("event_id"), "phi_exact")
    all_ = one.unionByName(events.withColumn("nth", F.lit(None).cast("int")).withColumn("phi_exact", F.lit(None).cast("double")))
    w = W.partitionBy(*by).orderBy("ts", F.col("event_id").isNotNull(), "nth", "event_id").rowsBetween(W.unboundedPreceding, 0)
    known = F.last(F.when(F.col("event_id").isNull(), F.struct("phi_exact")), ignorenulls=True).over(w)
    return all_.withColumn("k", known).filter("event_id is not null").select(*by, "event_id", "ts", F.col("k.phi_exact").alias("phi_exact"))


def hourly(edges: DataFrame, act: DataFrame, length: str = "24 hours", step: str = "1 hour") -> DataFrame:
    """Exact conductance of every topic in every hopping window, computed anew for each window; windows an hour apart are
    made within the scan."""
    if step == "1 hour":
        sums = scan.hourly(edges, windows.hours_of_spans(act, windows._hours(length)), (), windows._hours(length))
        return sums.select("topic", "window_end", "n_members", F.col("n").alias("n_out"), F.col("den").alias("n_from"), ratio(F.col("n"), F.col("den")).alias("phi_exact"))
    return conductance(edges, windows.hop_members(act, length, step), ["topic", "window_end"])


def sliding(edges: DataFrame, act: DataFrame, length: int = 24) -> DataFrame:
    """(topic, window_end, n_members, n_out, n_from, phi_exact) of hourly windows, from changes alone.

    A user's out-degree counts on its islands of membership, an edge is internal where an island of its tail meets one
    of its head; both add at the start and take off at the end, and running sums over the hours give every window.
    """
    own = windows.islands(act, length)
    deg = edges.groupBy(F.col("src").alias("user")).agg(F.count(F.lit(1)).alias("d"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long")

    def ends(df: DataFrame, n, d, i) -> DataFrame:
        at = F.explode(F.array(F.struct(F.col("enter").alias("h"), F.lit(1).alias("s")), F.struct(F.col("leave").alias("h"), F.lit(-1).alias("s")))).alias("e")
        return df.select("topic", n.alias("n"), d.alias("d"), i.alias("i"), at).select("topic", F.col("e.h").alias("h"), *((F.col(c) * F.col("e.s")).alias(c) for c in "ndi"))

    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    users = ends(own.join(deg, "user", "left").withColumn("d", zero("d")), one, F.col("d"), none)
    tail = own.select("topic", F.col("user").alias("src"), F.col("enter").alias("e1"), F.col("leave").alias("l1"))
    head = own.select("topic", F.col("user").alias("dst"), F.col("enter").alias("e2"), F.col("leave").alias("l2"))
    both = tail.join(edges, "src").join(head, ["topic", "dst"]).filter((F.col("e1") < F.col("l2")) & (F.col("e2") < F.col("l1")))
    both = both.select("topic", F.greatest("e1", "e2").alias("enter"), F.least("l1", "l2").alias("leave"))
    change = users.union(ends(both, none, none, one)).groupBy("topic", "h").agg(*(F.sum(c).alias(c) for c in "ndi"))
    w = W.partitionBy("topic").orderBy("h")
    run = change.select("topic", "h", *(F.sum(c).over(w).alias(c) for c in "ndi"), F.lead("h").over(w).alias("next"))
    # hours without a change repeat the last value; nothing is emitted while a topic has no member
    full = run.filter("n > 0").select("topic", "n", "d", "i", F.explode(F.sequence(F.col("h"), F.col("next") - 1)).alias("h"))
    out = F.col("d") - F.col("i")
    return full.select("topic", windows.hour_end(F.col("h")).alias("window_end"), F.col("n").alias("n_members"), out.alias("n_out"), F.col("d").alias("n_from"), ratio(out, F.col("d")).alias("phi_exact"))
