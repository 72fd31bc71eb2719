"""Streams of events as query groups: each window's distinct places are one group, answered by greedy descent.

All steps up to the groups are the same expressions for a table and for a stream; a stream answers each closed window
in ``foreachBatch`` against a stored network and index.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import lcg
from ..operators import greedy
from ..operators import index as ix
from ..operators import points as P
from ..operators.network import RoadNetwork
from ..plans.scratch import materialise

PROPS = "k INT"


def located(events: DataFrame, net: RoadNetwork) -> DataFrame:
    """``event_id, user_id, ts, e, pct``: every user has an edge by a random sequence, every event a place on it."""
    n = net.edges.count()
    return events.select("event_id", "user_id", "ts", (lcg("user_id", 3) % n).alias("e"), (F.col("event_id") % 101).alias("pct"))


def with_props(events: DataFrame) -> DataFrame:
    """Events with their JSON properties by the declared schema; malformed properties give nulls."""
    return events.withColumn("k", F.from_json("props", PROPS).getField("k")).where("k IS NOT NULL")


def groups(events: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """``start, e, pct``: the distinct places of each tumbling or sliding window.  On a stream, rows later than ``late`` drop."""
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    at = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.groupBy(at.alias("win"), "e", "pct").agg(F.count("*").alias("w")).select(F.col("win.start").alias("start"), "e", "pct", "w")


def _answer(spark: SparkSession, places: DataFrame, net: RoadNetwork, index: DataFrame | None = None) -> DataFrame:
    gid = F.unix_seconds(F.col("start").cast("timestamp"))
    seq = F.row_number().over(Window.partitionBy("start").orderBy("e", "pct"))
    points = materialise(P.locate(places.select(gid.alias("query_id"), seq.alias("q_seq"), "e", "pct", "w"), net), "stream")
    index = materialise(ix.build(net, "slice", P.ends(points)), "slice") if index is None else index
    return greedy.descend(points, net, index)[0]


def answer_windows(spark: SparkSession, events: DataFrame, net: RoadNetwork, width: str, slide: str | None = None, index: DataFrame | None = None) -> DataFrame:
    """Batch twin of the stream: ``query_id`` (window start in seconds) with the descent's answer."""
    return _answer(spark, groups(events, width, slide), net, index)


def stream_answers(events: DataFrame, net: RoadNetwork, sink: Callable[[DataFrame, int], None], checkpoint: str, width: str = "1 day", late: str = "1 hour", index: DataFrame | None = None):
    """Start a query that answers every window once it has closed and hands the answers to ``sink(frame, batch_id)``.

    A window's places leave the state in the batch in which the watermark passes its end, all together, so a group is
    complete when it is answered.
    """
    spark = events.sparkSession

    def batch(places: DataFrame, number: int) -> None:
        if not places.isEmpty():
            sink(_answer(spark, materialise(places, "places"), net, index), number)

    return groups(events, width, late=late).writeStream.outputMode("append").foreachBatch(batch).option("checkpointLocation", checkpoint).start()


def sessions(events: DataFrame, gap: str = "2 hours", late: str = "1 hour") -> DataFrame:
    """``user_id, start, end, n``: each user's sessions."""
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    return events.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def distinct_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Events without repeats of an id, remembering ids only as long as the watermark needs."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def latest_before(events: DataFrame, width: str) -> DataFrame:
    """As-of join: for every window end and user seen so far, the user's last event before that end."""
    ends = events.select(F.window("ts", width).getField("end").alias("end")).distinct()  # one row for each window
    known = events.select("user_id", "event_id", "ts")
    return known.join(F.broadcast(ends), F.col("ts") < F.col("end")).groupBy("user_id", "end").agg(F.max_by("event_id", F.struct("ts", "event_id")).alias("event_id"))


def last_places(events: DataFrame) -> DataFrame:
    """Stateful stream ``user_id, event_id, ts``: each user's latest event so far, updated as events arrive."""

    def update(key, batches, state):
        last = state.get if state.exists else (None, None)
        for b in batches:
            for i, t in zip(b["event_id"], b["ts"]):
                if last[0] is None or (t.value, int(i)) > (last[1], last[0]):
                    last = (int(i), t.value)
        state.update(last)
        yield pd.DataFrame({"user_id": [key[0]], "event_id": [last[0]], "ts": [pd.Timestamp(last[1])]})

    from pyspark.sql.streaming.state import GroupStateTimeout

    return events.select("user_id", "event_id", "ts").groupBy("user_id").applyInPandasWithState(update, "user_id long, event_id long, ts timestamp", "event_id long, ts long", "update", GroupStateTimeout.NoTimeout)
