"""Live conductance of topics over an activation stream.

State per topic: which hours each recent user was active in, the edge or neighbour ids of those users, the current
members, and for the fold its three filters. A window [end - length, end) is closed when the watermark passes its end;
windows close in order, on data or, for quiet topics, by an event-time timer, and a topic that has no activity left
gives up its state. Late rows are those the watermark has passed; Spark drops and counts them.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from cutwatch.operators.triples import Shape, empty, phi, slide
from cutwatch.sources.stores import edge_lists, neighbour_lists

HOUR_MS = 3_600_000
_OUT = "topic string, window_end timestamp, n_members long, phi_est double"


def _rank_phi(shape: Shape, members: list[int], ids: dict) -> float | None:
    """Rank-filter value of ordered members, from their neighbours' ids: apparent ranks over one running filter."""
    if not members:
        return None
    first = np.full(shape.m, len(members))
    ranks = np.arange(len(members))
    np.minimum.at(first, shape.rows(np.array(members)).ravel(), np.repeat(ranks, shape.n_hashes))
    tails, heads = [ids[u][0] for u in members], [ids[u][1] for u in members]
    near = np.concatenate(tails + heads)
    rank = np.concatenate([np.repeat(ranks, [len(x) for x in side]) for side in (tails, heads)])
    other = near != np.array(members)[rank]
    den = sum(len(x) for x in tails)
    loops = int((~other[:den]).sum())
    cut = int((first[shape.rows(near[other])].max(axis=1) < rank[other]).sum())
    return (den - loops - cut) / den if den else None


def _advance(topic: str, own: dict, upto: int, shape: Shape, length: int, method: str) -> list[tuple]:
    """Closes the windows that end at hours up to ``upto``."""
    rows = []
    while own["hours"] and own["next"] <= upto:
        end = own["next"]
        for u in list(own["hours"]):
            own["hours"][u] = {h: at for h, at in own["hours"][u].items() if h >= end - length}
        now = {u for u, hs in own["hours"].items() if any(h < end for h in hs)}
        leave, enter = sorted(own["members"] - now), sorted(now - own["members"])
        if method == "triple":
            own["triple"] = slide(shape, own["triple"], [own["ids"][u] for u in leave], [own["ids"][u] for u in enter])
            value = phi(shape, own["triple"])
        else:
            order = sorted(now, key=lambda u: (min(at for h, at in own["hours"][u].items() if h < end), u))
            value = _rank_phi(shape, order, own["ids"])
        own["members"] = now
        for u in leave:
            if not own["hours"].get(u):
                own["hours"].pop(u, None)
                own["ids"].pop(u, None)
        if now:
            rows.append((topic, pd.Timestamp(end * HOUR_MS, unit="ms"), len(now), value))
        own["next"] = end + 1
        if not now:  # nothing until the next activity's window
            ahead = [h for hs in own["hours"].values() for h in hs]
            own["next"] = max(own["next"], min(ahead) + 1) if ahead else own["next"]
    return rows


def track(activations: DataFrame, edges: DataFrame, method: str = "triple", m: int = 40_000, n_hashes: int = 3, seed: int = 42, counter_bits: int = 2, length: int = 24, watermark: str = "1 hour") -> DataFrame:
    """Streaming frame (topic, window_end, n_members, phi_est) of hourly windows of ``length`` hours, update mode.

    ``activations`` is a stream of (event_id, ts, user, topic). ``method`` 'triple' slides three counting filters,
    'rank' recomputes the rank-filter value of each window from the active users.
    """
    shape = Shape(m, n_hashes, seed, counter_bits)
    lists = edge_lists(edges) if method == "triple" else neighbour_lists(edges)
    none = F.array().cast("array<long>")
    fed = activations.withWatermark("ts", watermark).join(lists, "user", "left")
    fed = fed.select("topic", "ts", "user", F.coalesce("out_ids", none).alias("out_ids"), F.coalesce("in_ids", none).alias("in_ids"))

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        own = pickle.loads(state.get[0]) if state.exists else {"hours": {}, "ids": {}, "members": set(), "next": None, "triple": empty(shape)}
        for pdf in batches:
            for r in pdf.itertuples(index=False):
                ms = int(r.ts.value // 1_000_000)
                hour = ms // HOUR_MS
                hours = own["hours"].setdefault(r.user, {})
                hours[hour] = min(hours.get(hour, r.ts.value), r.ts.value)
                own["ids"].setdefault(r.user, (np.asarray(r.out_ids, dtype=np.int64), np.asarray(r.in_ids, dtype=np.int64)))
                if own["next"] is None or not own["members"]:
                    own["next"] = min(own["next"] or hour + 1, hour + 1)
        mark = state.getCurrentWatermarkMs()
        rows = _advance(key[0], own, mark // HOUR_MS, shape, length, method) if mark > 0 and own["next"] is not None else []
        if own["hours"] or own["members"]:
            state.update((pickle.dumps(own),))
            state.setTimeoutTimestamp(max(own["next"] * HOUR_MS, mark + 1))
        elif state.exists:
            state.remove()
        if rows:
            yield pd.DataFrame(rows, columns=["topic", "window_end", "n_members", "phi_est"])

    return fed.groupBy("topic").applyInPandasWithState(run, _OUT, "own binary", "update", GroupStateTimeout.EventTimeTimeout)


def unique(activations: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Stream without the repeats that overlapping crawls bring, within the watermark."""
    return activations.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def counts(activations: DataFrame, length: str = "24 hours", step: str = "1 hour", watermark: str = "1 hour") -> DataFrame:
    """Stream of (topic, window_end, n_events, n_users) per hopping window; users are counted approximately."""
    w = F.window("ts", length, step)
    by = activations.withWatermark("ts", watermark).groupBy("topic", w.alias("w"))
    return by.agg(F.count(F.lit(1)).alias("n_events"), F.approx_count_distinct("user").alias("n_users")).select("topic", F.col("w.end").alias("window_end"), "n_events", "n_users")
