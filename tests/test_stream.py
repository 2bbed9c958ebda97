"""The live tracker against the batch replay."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from cutwatch.operators import snapshot, triples, windows
from cutwatch.plans import queries as q
from cutwatch.sources import tables as t
from cutwatch.streaming import tracker


@pytest.fixture(scope="module")
def feed(spark, sf, tmp_path_factory):
    """Events of a dozen days, one file a day, written in order of time."""
    d = tmp_path_factory.mktemp("feed")
    events = t.table(spark, sf, "events").filter("ts < timestamp_ntz'2024-01-13'").toPandas()
    for i, (_, day) in enumerate(sorted(events.groupby(events["ts"].dt.date), key=lambda x: x[0])):
        path = d / f"{i:03}.parquet"
        day.astype({"ts": "datetime64[us]"}).to_parquet(path)
        import os

        os.utime(path, (1_700_000_000 + i, 1_700_000_000 + i))
    return f"file://{d}"


def _run(spark, df, name, checkpoint):
    s = df.writeStream.format("memory").queryName(name).outputMode("update").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    s.awaitTermination(240)
    return spark.table(name)


@pytest.mark.parametrize("method", ["triple", "rank"])
def test_tracker_equals_replay(spark, sf, feed, tmp_path, method):
    e = t.order_succession(spark, sf)
    act = t.by_topic(t.stream_activations(spark, feed), "")
    got = _run(spark, tracker.track(act, e, method, m=2048), f"live_{method}", f"file://{tmp_path}/c").withColumn("window_end", F.col("window_end").cast("timestamp_ntz"))
    batch = q.types(spark, sf).filter("ts < timestamp'2024-01-13'")
    if method == "triple":
        want = triples.replay(e, batch, 2048)
    else:
        want = snapshot.rank_filter_conductance(e, windows.rank_members(windows.hop_members(batch), q.TW), q.TW, 2048).select(*q.TW, "n_members", "phi_est")
    last = got.agg(F.max("window_end")).first()[0]
    assert got.count() > 500
    w = want.filter(F.col("window_end") <= F.lit(last)).withColumnsRenamed({"n_members": "n", "phi_est": "p"})
    both = got.join(w, q.TW, "left")
    assert both.filter("n is null or n <> n_members or abs(coalesce(p, -1) - coalesce(phi_est, -1)) > 1e-9").count() == 0


def test_unique_and_counts(spark, feed, tmp_path):
    act = t.by_topic(t.stream_activations(spark, feed), "")
    twice = act.union(act)
    n = _run(spark, tracker.unique(twice.select("event_id", "ts", "user", "topic")), "uniq", f"file://{tmp_path}/u").count()
    assert n == spark.read.parquet(feed).count()
    assert _run(spark, tracker.counts(act), "counts", f"file://{tmp_path}/n").count() > 100


def test_streams_join_within_a_day(spark, feed, tmp_path):
    """Signups meet the same user's purchases of the next day, stream against stream."""
    act = t.by_topic(t.stream_activations(spark, feed), "").select("ts", "user", "topic")
    side = lambda kind, at, who: act.filter(F.col("topic") == kind).select(F.col("ts").alias(at), F.col("user").alias(who)).withWatermark(at, "1 hour")
    a, b = side("signup", "since", "newcomer"), side("purchase", "bought", "buyer")
    met = a.join(b, F.expr("newcomer = buyer and bought between since and since + interval 24 hours"))
    s = met.writeStream.format("memory").queryName("met").outputMode("append").option("checkpointLocation", f"file://{tmp_path}/j").trigger(availableNow=True).start()
    s.awaitTermination(240)
    e = spark.read.parquet(feed)
    x, y = e.filter("event_type = 'signup'"), e.filter("event_type = 'purchase'")
    want = x.alias("x").join(y.alias("y"), F.expr("x.user_id = y.user_id and y.ts between x.ts and x.ts + interval 24 hours")).count()
    assert spark.table("met").count() == want
