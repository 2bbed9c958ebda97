"""Members of topics in time windows, and how they change."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

NTZ = "timestamp_ntz"


def _hours(interval: str) -> int:
    n, unit = interval.split()
    return int(n) * {"h": 1, "d": 24}[unit[0]]


def hop_members(act: DataFrame, length: str = "24 hours", step: str = "1 hour") -> DataFrame:
    """(topic, window_end, user, first_ts): users active in the half-open windows [end - length, end).

    ``act`` has (ts, user, topic). Activity is reduced to the first per (topic, user, step) before it is copied into
    the windows that hold that step, so the copies follow distinct users, not events. Length is a whole number of
    steps; both in hours or days.

    The copies are made by a join, not by ``explode``: the optimizer takes a generator's rows for as many as came in
    and would broadcast members of 24 times that size, which the driver cannot hold.
    """
    n, s = _hours(length), _hours(step)
    if n % s:
        raise ValueError("length must be a multiple of step")
    slot = F.window("ts", f"{s} hours").alias("w") if s > 1 else None
    start = F.date_trunc("hour", "ts") if s == 1 else F.col("w.start")
    seen = act.select("*", slot) if slot is not None else act
    first = seen.groupBy("topic", "user", start.alias("slot")).agg(F.min("ts").alias("first_ts"))
    spread = first.crossJoin(F.broadcast(act.sparkSession.range(s, n + 1, s, 1).toDF("h")))
    end = (F.unix_seconds("slot") + F.col("h") * 3600).cast("timestamp")
    return spread.groupBy("topic", end.cast(NTZ).alias("window_end"), "user").agg(F.min("first_ts").cast(NTZ).alias("first_ts"))


def hours_of_spans(act: DataFrame, length: int = 24) -> DataFrame:
    """(topic, span, user, start, first): the hours (seconds since 1970) in which users were active on a topic and the
    first activity there (microseconds), once for each span of ``length`` hours in which a window that holds the hour
    ends: two at most. The windows of a span are made from its rows alone (``scan.hourly``)."""
    start = F.unix_seconds(F.date_trunc("hour", "ts"))
    first = act.groupBy("topic", "user", start.alias("start")).agg(F.unix_micros(F.min(F.col("ts").cast("timestamp"))).alias("first"))
    span = (F.floor((F.col("start") + 3600) / (3600 * length)) + F.col("later")).cast("long")
    both = first.crossJoin(F.broadcast(act.sparkSession.range(0, 2, 1, 1).toDF("later"))).withColumn("span", span)
    held = (F.col("span") * (3600 * length) <= F.col("start") + 3600 * length) | (F.col("later") == 0)
    return both.filter(held).select("topic", "span", "user", "start", "first")


def members(act: DataFrame, kind: str = "hopping", length: str = "24 hours", step: str = "1 hour", gap: str = "6 hours") -> DataFrame:
    """(topic, window_end, user, first_ts) over hopping, tumbling or session windows."""
    if kind == "hopping":
        return hop_members(act, length, step)
    if kind == "tumbling":
        return act.groupBy("topic", F.window("ts", length).alias("w"), "user").agg(F.min("ts").cast(NTZ).alias("first_ts")).select("topic", F.col("w.end").cast(NTZ).alias("window_end"), "user", "first_ts")
    if kind == "session":
        own = act.groupBy("topic", "user", F.session_window("ts", gap).alias("w")).agg(F.min("ts").cast(NTZ).alias("first_ts"))
        return own.select("topic", F.col("w.end").cast(NTZ).alias("window_end"), "user", "first_ts")
    raise ValueError(f"unknown kind {kind}")


def rank_members(members: DataFrame, by: Sequence[str], order: str = "arrival", degrees: DataFrame | None = None) -> DataFrame:
    """Adds ``rank`` from 1 within a community: by ``arrival``, ``id``, ``outdegree_desc`` or ``outdegree_asc``."""
    if order.startswith("outdegree"):
        members = members.join(degrees.select(F.col("v").alias("user"), "out_deg"), "user", "left")
        d = F.coalesce("out_deg", F.lit(0))
        keys: list[Column] = [F.desc(d) if order.endswith("desc") else F.asc(d), F.col("user")]
    else:
        keys = {"arrival": [F.col("first_ts"), F.col("user")], "id": [F.col("user")]}[order]
    w = W.partitionBy(*by).orderBy(*keys)
    out = members.withColumn("rank", F.row_number().over(w).cast("int"))
    return out.drop("out_deg") if order.startswith("outdegree") else out


def islands(act: DataFrame, length: int = 24) -> DataFrame:
    """(topic, user, enter, leave): hours as numbers since 1970; the user is a member of the windows that end in
    [enter, leave). Activity in hour h counts for windows that end in h + 1 to h + length."""
    hour = F.floor(F.unix_seconds("ts") / 3600).cast("long")
    h = act.select("topic", "user", hour.alias("h")).distinct()
    w = W.partitionBy("topic", "user").orderBy("h")
    fresh = F.coalesce(F.col("h") - F.lag("h").over(w) > length, F.lit(True))
    run = F.sum(F.col("fresh").cast("int")).over(w)
    marked = h.withColumn("fresh", fresh).withColumn("run", run)
    return marked.groupBy("topic", "user", "run").agg((F.min("h") + 1).alias("enter"), (F.max("h") + 1 + length).alias("leave")).drop("run")


def hour_end(h: Column) -> Column:
    return (h * 3600).cast("timestamp").cast(NTZ)


def deltas(act: DataFrame, length: int = 24) -> DataFrame:
    """(topic, window_end, user, change): +1 where a user enters a window that the one an hour before did not hold,
    -1 where the user is gone. One row at each end of an island, whatever the window's length."""
    ends = F.explode(F.array(F.struct(F.col("enter").alias("h"), F.lit(1).alias("change")), F.struct(F.col("leave").alias("h"), F.lit(-1).alias("change")))).alias("e")
    return islands(act, length).select("topic", "user", ends).select("topic", hour_end(F.col("e.h")).alias("window_end"), "user", F.col("e.change").alias("change"))


def activated_edges(act: DataFrame, edges: DataFrame, window: str = "24 hours") -> DataFrame:
    """(topic, window_end, src, dst, n_activations, first_ts, last_ts): a post by src activates src's edge to dst
    where dst was active on the topic in the same tumbling window by then."""
    end = F.window("ts", window)["end"].cast(NTZ)
    posts = act.select("topic", end.alias("window_end"), "user", F.col("ts").cast(NTZ).alias("ts"))
    first = posts.groupBy("topic", "window_end", F.col("user").alias("dst")).agg(F.min("ts").alias("since"))
    met = posts.withColumnRenamed("user", "src").join(edges, "src").join(first, ["topic", "window_end", "dst"]).filter("since <= ts")
    return met.groupBy("topic", "window_end", "src", "dst").agg(F.count(F.lit(1)).alias("n_activations"), F.min("ts").alias("first_ts"), F.max("ts").alias("last_ts"))
