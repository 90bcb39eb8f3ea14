"""Streams of events and arcs: windows that close, an audit against a released order, a release of each closed window.

Late rows are those behind the watermark; they are dropped, and closed windows aren't released again. A global
succession of users can't be streamed exactly: it needs a total order of all events. What is streamed here are bipartite arcs
between users and kinds of events, and successions inside one shard."""

from __future__ import annotations

import json
from collections.abc import Iterator
from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import assign, weights
from .graph import label


def window_edges(events: DataFrame, size: str, slide: str | None = None, session_gap: str | None = None, late: str = "10 minutes") -> DataFrame:
    """opens, src (user), kind, n: counts in tumbling, sliding or session windows, for batches and streams alike."""
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    if session_gap:
        w = F.session_window("ts", session_gap)
    else:
        w = F.window("ts", size, slide) if slide else F.window("ts", size)
    out = events.groupBy(w.alias("w"), F.col("user_id"), F.col("event_type")).agg(F.count("*").alias("n"))
    return out.select(F.col("w.start").alias("opens"), F.col("user_id").alias("src"), F.col("event_type").alias("kind"), "n")


def audit(stream: DataFrame, order: DataFrame) -> DataFrame:
    """Arriving arcs (src, dst, w) with breaks: whether the arc would be a shorter way than the released tree's."""
    d = order.select("v", "d")
    a, b = d.select(F.col("v").alias("src"), F.col("d").alias("d_src")), d.select(F.col("v").alias("dst"), F.col("d").alias("d_dst"))
    met = stream.join(a, "src", "left").join(b, "dst", "left")
    shorter = F.col("d_src").isNotNull() & (F.col("d_dst").isNull() | (F.col("d_src") + F.col("w") < F.col("d_dst")))
    return met.select("src", "dst", "w", shorter.alias("breaks"))


def anonymize_windows(stream: DataFrame, path: str, source: int = 0, checkpoint: str | None = None, **options):
    """Release each batch of a stream of arcs (src, dst, w) as path/batch=N; a batch that is run again
    replaces its own folder."""

    def release(batch: DataFrame, batch_id: int) -> None:
        edges = batch.select("src", "dst", "w").groupBy("src", "dst").agg(F.min("w").alias("w"))
        if not edges.isEmpty():
            assign.anonymize(edges, source, **options).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    writer = stream.writeStream.foreachBatch(release)
    return writer.option("checkpointLocation", checkpoint) if checkpoint else writer


def late_rows(query) -> int:
    """Rows that a query's stateful operators dropped behind the watermark, over the batches whose progress is kept."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in json.loads(p.json)["stateOperators"])


def _successor(key: tuple, batches: Iterator, state, ttl_ms: int | None = None) -> Iterator:
    import pandas as pd

    if state.hasTimedOut:
        state.remove()
        return
    last = state.get[0] if state.exists else None
    rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
    before = rows["user_id"].shift(1)
    if last is not None:
        before.iloc[0] = last
    state.update((int(rows["user_id"].iloc[-1]),))
    if ttl_ms:
        state.setTimeoutTimestamp(max(int(rows["at"].max()), state.getCurrentWatermarkMs()) + ttl_ms)
    keep = before.notna() & (before != rows["user_id"])
    yield pd.DataFrame({"shard": key[0], "src": before[keep].astype("int64"), "dst": rows["user_id"][keep].astype("int64")})


def shard_successions(events: DataFrame, shards: int = 16, ttl_ms: int | None = None, late: str = "10 minutes") -> DataFrame:
    """shard, src, dst: users of consecutive events in each shard of event ids, the last user kept as state.
    With ttl_ms, a shard's state goes when the watermark, late behind the newest event, is that far past the shard's last."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    keyed = events.select(F.pmod("event_id", F.lit(shards)).cast("long").alias("shard"), "event_id", "user_id", "ts", F.unix_millis("ts").alias("at"))
    if ttl_ms:
        keyed = keyed.withWatermark("ts", late)
    until = GroupStateTimeout.EventTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout
    return keyed.groupBy("shard").applyInPandasWithState(partial(_successor, ttl_ms=ttl_ms), "shard long, src long, dst long", "last long", "append", until)


def drawn_arcs(window: DataFrame, kinds: DataFrame) -> DataFrame:
    """Arcs (src, dst, w) from window_edges: users to kinds (kind, id), with drawn weights."""
    arcs = window.join(F.broadcast(kinds), "kind").select("src", F.col("id").alias("dst")).distinct()
    return weights.uniform(arcs)


__all__ = ["anonymize_windows", "audit", "drawn_arcs", "label", "late_rows", "shard_successions", "window_edges"]
