"""Groups from a stream of positions: the positions of a window, or the last one of each user, against static points."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQueryListener
from pyspark.sql.streaming.state import GroupStateTimeout

from meetpoint.operators.scans import box_scan
from meetpoint.plans.layout import Layout


def timed(df: DataFrame, ts: str) -> DataFrame:
    """Event time as TIMESTAMP: a watermark refuses TIMESTAMP_NTZ."""
    return df.withColumn(ts, F.col(ts).cast("timestamp"))


def window_groups(stream: DataFrame, ts: str = "ts", window: str = "1 hour", slide: str | None = None, watermark: str = "10 minutes", session: str | None = None, dedupe: str | None = None, points: list[str] = ("c0", "c1")) -> DataFrame:
    """(group_id, positions): a row for each closed window, tumbling, sliding or, by the gap named, of sessions. Late rows are dropped.

    group_id is the window's start in seconds.  dedupe: an id column, of which replayed rows go.
    """
    s = timed(stream, ts).withWatermark(ts, watermark)
    if dedupe:
        s = s.dropDuplicatesWithinWatermark([dedupe])
    w = F.session_window(ts, session) if session else F.window(ts, window, slide or window)
    return s.groupBy(w.alias("w")).agg(F.collect_list(F.struct(*points)).alias("positions")).select(F.unix_timestamp("w.start").alias("group_id"), "positions")


class LateRows(StreamingQueryListener):
    """Counts the rows that queries drop as late, by query id; add it by spark.streams.addListener().

    Duplicates that dropDuplicatesWithinWatermark finds are not counted, only rows behind the watermark.
    """

    def __init__(self) -> None:
        self.dropped: dict[str, int] = {}
        self.ended: set[str] = set()

    def onQueryStarted(self, event) -> None:
        self.dropped.setdefault(str(event.id), 0)

    def onQueryProgress(self, event) -> None:
        of = str(event.progress.id)
        self.dropped[of] = self.dropped.get(of, 0) + sum(s.numRowsDroppedByWatermark for s in event.progress.stateOperators)

    def onQueryIdle(self, event) -> None:
        pass

    def onQueryTerminated(self, event) -> None:
        self.ended.add(str(event.id))


def queries_of(groups: DataFrame) -> DataFrame:
    return groups.select("group_id", F.explode("positions").alias("p")).select("group_id", "p.*")


def stream_group_nearest(stream: DataFrame, layout: Layout, k: int, sink: str, checkpoint: str, trigger: dict | None = None, **window):
    """A query that writes (group_id, rk, point_id, td) of each closed window to a Parquet folder; a replayed batch overwrites its own."""

    def each(batch: DataFrame, number: int) -> None:
        rows = queries_of(batch).persist()
        if not rows.isEmpty():
            box_scan(layout, rows, k).df.write.mode("overwrite").parquet(f"{sink}/batch={number}")
        rows.unpersist()

    out = window_groups(stream, **window).writeStream.foreachBatch(each).outputMode("append").option("checkpointLocation", checkpoint)
    return out.trigger(**(trigger or {"availableNow": True})).start()


def last_positions(stream: DataFrame, user: str = "user_id", ts: str = "ts", silent: str = "1 day", watermark: str = "10 minutes") -> DataFrame:
    """(user_id, c0, c1, ts): each user's last position, again whenever it changes. Users silent for long leave the state."""
    seconds = {"day": 86_400, "hour": 3_600, "minute": 60}[silent.split()[1].rstrip("s")] * int(silent.split()[0])

    def keep(key, batches, state):
        import pandas as pd

        if state.hasTimedOut:
            state.remove()
            return
        last = state.get if state.exists else None
        for pdf in batches:
            for t, x, y in zip(pdf["t"], pdf["c0"], pdf["c1"], strict=True):
                if last is None or t >= last[0]:
                    last = (float(t), float(x), float(y))
        if last is not None:
            state.update(last)
            state.setTimeoutTimestamp(max(int(last[0] * 1000), state.getCurrentWatermarkMs()) + seconds * 1000)
            yield pd.DataFrame([(int(key[0]), last[1], last[2], last[0])], columns=["user_id", "c0", "c1", "t"])

    s = timed(stream, ts).withWatermark(ts, watermark).select(F.col(user).cast("long").alias("user_id"), "c0", "c1", ts, F.col(ts).cast("double").alias("t"))
    return s.groupBy("user_id").applyInPandasWithState(keep, "user_id long, c0 double, c1 double, t double", "t double, c0 double, c1 double", "append", GroupStateTimeout.EventTimeTimeout)
