"""Messages as they arrive: stateless matching in micro-batches, and assembly of messages from events."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from treecast import plans
from treecast.catalog import Catalog
from treecast.sources.levels import number_nodes


def stream_extracts(elements: DataFrame, catalog: Callable[[], Catalog], depth: int, sink: str, checkpoint: str):
    """Match a stream of elements (msg_id, key, label, attrs, text; a message within one batch) and append extracts.

    The catalog is asked for anew in every batch, so subscriptions change between batches. A batch writes its own
    folder and overwrites it when it is run again, so a restart adds nothing twice."""

    def one(batch: DataFrame, number: int) -> None:
        nodes = number_nodes(batch, depth)
        plans.run(nodes, catalog()).write.mode("overwrite").parquet(f"{sink}/batch={number}")

    return elements.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint)


def deliver_stream(rows: DataFrame, form: str, checkpoint: str, path: str | None = None, name: str | None = None, mode: str = "append"):
    """A stream's writer: files of a format at a path, or `memory` (by name), `console` or `noop` without one."""
    writer = rows.writeStream.format(form).outputMode(mode).option("checkpointLocation", checkpoint)
    writer = writer.option("path", path) if path else writer
    return writer.queryName(name) if name else writer


def assemble(events: DataFrame, kind: str = "session", width: str = "30 minutes", slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """Messages of one user's events in a session, tumbling or sliding window: user, start, end and events in order.

    In a stream, events later than the watermark are dropped by Spark, as is usual for windows."""
    by = F.session_window("ts", width) if kind == "session" else F.window("ts", width, slide) if slide else F.window("ts", width)
    rows = events.withWatermark("ts", watermark).groupBy("user_id", by.alias("w"))
    out = rows.agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type", "value", "props"))).alias("events"))
    return out.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "events")


def drop_resent(events: DataFrame, key: str = "event_id", watermark: str = "1 hour") -> DataFrame:
    """Each event once within the watermark."""
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark([key])


#: What a closed message says: user, first and last event, how many, and whether an end marker closed it.
CLOSED = "user_id long, first_id long, last_id long, n_events long, by_marker boolean"


def close_messages(events: DataFrame, marker: str, idle_ms: int = 1_800_000, watermark: str = "1 hour") -> DataFrame:
    """Messages with state of their own: a user's events make one message until an event of type `marker` closes it, or
    until the watermark is `idle_ms` past its last event. Rows: see CLOSED. Events must reach a user in order of time
    within a batch or before it; state is one row of five numbers for each open message."""

    def run(key: tuple, batches: Iterable[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            first, last, n, _ = state.get
            state.remove()
            yield pd.DataFrame([(key[0], first, last, n, False)], columns=["user_id", "first_id", "last_id", "n_events", "by_marker"])
            return
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        held = state.get if state.exists else None
        out = []
        for ts, event, kind in zip(rows["ts"], rows["event_id"], rows["event_type"], strict=True):
            at = int(ts.timestamp() * 1000)
            if held is not None and at > held[3] + idle_ms:
                out.append((key[0], *held[:3], False))
                held = None
            held = (event, event, 1, at) if held is None else (held[0], event, held[2] + 1, max(at, held[3]))
            if kind == marker:
                out.append((key[0], *held[:3], True))
                held = None
        if held is None:
            if state.exists:
                state.remove()
        else:
            state.update(tuple(int(x) for x in held))
            state.setTimeoutTimestamp(max(held[3] + idle_ms, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["user_id", "first_id", "last_id", "n_events", "by_marker"])

    rows = events.withWatermark("ts", watermark).select("user_id", "ts", "event_id", "event_type")
    return rows.groupBy("user_id").applyInPandasWithState(run, CLOSED, "first long, last long, n long, at long", "append", GroupStateTimeout.EventTimeTimeout)
