"""Stateful pairing of a stream of reports: each object's last motion is kept by key, and is forgotten when its horizon has passed."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..config import Horizon

_UPDATE = "op string, now int, ref_t int, oid long, x long, y long, vx long, vy long"


def paired_stream(reports: DataFrame, horizon: Horizon = Horizon(), tick_ms: int = 8 * 3600 * 1000, start_ms: int = 1704067200000) -> DataFrame:
    """Streaming ``reports(ts, event_id, oid, ref_t, x, y, vx, vy)`` -> updates: an insertion per report, and a deletion of the object's previous motion if it still reaches.

    The state of a silent object is dropped once the watermark passes its last report's tick plus the horizon. Reports of an object are taken in the order of their ticks
    within a batch, those of one tick by event_id; a report that is older than the kept motion is late and inserts nothing.
    """
    span = horizon.length

    def pair(key: tuple, chunks: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(chunks)).sort_values(["ref_t", "event_id"])
        last = tuple(state.get) if state.exists else None
        out = []
        for r in rows.itertuples():
            if last and (r.ref_t, r.event_id) <= (last[0], last[5]):
                continue
            if last and last[0] + span >= r.ref_t:
                out.append(("D", r.ref_t, last[0], key[0], *last[1:5]))
            last = (int(r.ref_t), int(r.x), int(r.y), int(r.vx), int(r.vy), int(r.event_id))
            out.append(("I", r.ref_t, r.ref_t, key[0], *last[1:5]))
        if last:
            state.update(last)
            state.setTimeoutTimestamp(max(start_ms + (last[0] + span + 1) * tick_ms, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["op", "now", "ref_t", "oid", "x", "y", "vx", "vy"])

    keyed = reports.withWatermark("ts", f"{horizon.update * tick_ms} milliseconds").groupBy("oid")
    return keyed.applyInPandasWithState(pair, _UPDATE, "ref_t int, x long, y long, vx long, vy long, event_id long", "append", GroupStateTimeout.EventTimeTimeout)
