"""Session trees on streams: windows with late data, comparison with templates, drift from session to session.

The same functions take static tables, so a stream read to its end gives what a batch gives.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from canopy.lanes.engine import run
from canopy.model import Tree, from_depths


def _watermarked(events: DataFrame, delay: str) -> DataFrame:
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return e.withWatermark("ts", delay)


def session_windows(events: DataFrame, gap: str = "12 hours", delay: str = "1 day") -> DataFrame:
    """user_id, start, end, types (event types in time order): one row per closed session.  Later rows than ``delay`` are left out."""
    e = _watermarked(events, delay)
    g = e.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("x"))
    return g.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), F.transform("x", lambda r: r["event_type"]).alias("types"))


def window_trees(events: DataFrame, width: str, slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """Tumbling or sliding windows: user_id, start, end, types."""
    e = _watermarked(events, delay)
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    g = e.groupBy("user_id", w.alias("w")).agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("x"))
    return g.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), F.transform("x", lambda r: r["event_type"]).alias("types"))


def session_spans(events: DataFrame, gap_hours: float = 12.0) -> DataFrame:
    """user_id, session, start, end, events of each session of a table."""
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    at = F.col("ts").cast("timestamp").cast("double")
    new = F.coalesce((at - F.lag(at).over(w) > gap_hours * 3600).cast("int"), F.lit(1))
    e = events.withColumn("new", new).withColumn("session", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("int"))
    return e.groupBy("user_id", "session").agg(F.min("ts").alias("start"), F.max("ts").alias("end"), F.count(F.lit(1)).alias("events"))


def _star(types, codes: dict[str, int]) -> Tree:
    """A session: a root over its events."""
    keys = [codes.setdefault(t, len(codes) + 1) for t in types]
    return from_depths([0, *[1] * len(keys)], np.array([0, *keys], dtype=np.int64))


def template_distance(sessions: DataFrame, templates: list[tuple[str, list[str]]]) -> DataFrame:
    """Each session with its nearest template and the distance (ties: first by name).  Templates are a short list, part of the plan."""

    def nearest(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            codes: dict[str, int] = {}
            named = sorted(templates)
            pairs = [(_star(t, codes), _star(tt, codes)) for t in b["types"] for _, tt in named]
            if not pairs:
                continue
            done = run(pairs)
            d = np.array([done.distance(p) for p in range(len(pairs))]).reshape(len(b), len(named))
            best = d.argmin(1)
            yield pd.DataFrame({"user_id": b["user_id"], "start": b["start"], "template": [named[k][0] for k in best], "distance": d[np.arange(len(b)), best]})

    return sessions.select("user_id", "start", "types").mapInPandas(nearest, "user_id bigint, start timestamp, template string, distance double")


class _Drift(StatefulProcessor):
    def init(self, handle) -> None:
        self.last = handle.getValueState("last", "start timestamp, types array<string>")

    def handleInputRows(self, key, rows, timerValues):
        new = pd.concat(list(rows)).sort_values("start")
        before = list(self.last.get()[1]) if self.last.exists() else None
        out, types = [], None
        for start, types in zip(new["start"], new["types"], strict=True):
            if before is not None:
                codes: dict[str, int] = {}
                out.append((int(key[0]), start, run([(_star(before, codes), _star(types, codes))]).distance(0)))
            before = list(types)
        self.last.update((start.to_pydatetime(), before))
        yield pd.DataFrame(out, columns=["user_id", "start", "distance"])

    def close(self) -> None:
        pass


def drift(sessions: DataFrame) -> DataFrame:
    """user_id, start, distance of each session to the user's session before; only the last session is state."""
    return sessions.select("user_id", "start", "types").groupBy("user_id").transformWithStateInPandas(
        statefulProcessor=_Drift(), outputStructType="user_id bigint, start timestamp, distance double", outputMode="Append", timeMode="None"
    )


def drift_batch(sessions: DataFrame) -> DataFrame:
    """The same on a table: lag over the user's sessions."""
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("start")
    both = sessions.select("user_id", "start", "types", F.lag("types").over(w).alias("before")).where("before is not null")

    def compare(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            codes: dict[str, int] = {}
            done = run([(_star(x, codes), _star(y, codes)) for x, y in zip(b["before"], b["types"], strict=True)])
            yield pd.DataFrame({"user_id": b["user_id"], "start": b["start"], "distance": [done.distance(p) for p in range(len(b))]})

    return both.mapInPandas(compare, "user_id bigint, start timestamp, distance double")


def dedup(stream: DataFrame, keys: list[str], delay: str = "1 day") -> DataFrame:
    """First row of each key within the watermark."""
    s = _watermarked(stream, delay)
    return s.dropDuplicatesWithinWatermark(keys) if s.isStreaming else s.dropDuplicates(keys)


def session_pairs(left: DataFrame, right: DataFrame, within: str = "1 day", delay: str = "1 day") -> DataFrame:
    """Events of two streams of one user whose times differ by at most ``within``."""
    a = _watermarked(left, delay).select("user_id", F.col("ts").alias("l_ts"), F.col("event_id").alias("l_id"))
    b = _watermarked(right, delay).select(F.col("user_id").alias("r_user"), F.col("ts").alias("r_ts"), F.col("event_id").alias("r_id"))
    return a.join(b, F.expr(f"user_id = r_user and r_ts >= l_ts and r_ts <= l_ts + interval {within}")).drop("r_user")
