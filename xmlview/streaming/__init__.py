"""Views over streams: windows, late data, sets, joins, open elements, and documents batch by batch.

A recursive view has no bound on a stream's state, so it is refused; batch by batch it is allowed, each batch being an instance of its own.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery

from ..dtd import recursive_types
from ..functions import element
from ..grammar import ViewGrammar

#: The events' columns; file streams need them beforehand.
EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


class StreamingRecursionError(ValueError):
    """A recursive view over a stream."""


def event_stream(spark: SparkSession, folder: str, files_at_once: int = 1, schema: str = EVENTS) -> DataFrame:
    """Events as Parquet files arrive in a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_at_once).parquet(folder)


def window_of(kind: str, length: str, slide: str | None = None):
    """A tumbling, sliding or session window over ts."""
    if kind == "session":
        return F.session_window("ts", length)
    if kind == "sliding":
        return F.window("ts", length, slide)
    if kind == "tumbling":
        return F.window("ts", length)
    raise ValueError(f"no such window: {kind}")


def window_fragments(events: DataFrame, kind: str = "tumbling", length: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """(start, end, user_id, n, xml): the document fragment of each window and user, once the watermark has passed its end; later events are dropped."""
    act = element("act", element("kind", F.col("event_type")), element("id", F.col("event_id").cast("string")))
    inside = events.withWatermark("ts", late).groupBy(window_of(kind, length, slide).alias("w"), "user_id")
    acts = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", act.alias("xml")))), lambda a: a["xml"]), "")
    return inside.agg(F.count("*").alias("n"), element("user", acts).alias("xml")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n", "xml")


def distinct_events(events: DataFrame, keys: list[str], late: str = "1 day") -> DataFrame:
    """Each event once, as a star ranges over a set: repeats within the watermark go."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def with_dimension(events: DataFrame, table: DataFrame, on: str, how: str = "inner") -> DataFrame:
    """A rule body over a stream and a stored relation."""
    return events.join(table, on, how)


def followed_by(first: DataFrame, then: DataFrame, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Pairs of events of a user, the second at most so much later: two streams, two watermarks."""
    a = first.withWatermark("ts", late).select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("first_id"))
    b = then.withWatermark("ts", late).select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("then_id"))
    return a.join(b, (F.col("u1") == F.col("u2")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {within}"))).select(F.col("u1").alias("user_id"), "first_id", "then_id")


def open_elements(events: DataFrame, idle: str = "2 hours", late: str = "1 day") -> DataFrame:
    """(user_id, started, n, xml): a user's element stays open while events come, and is closed and emitted when the watermark is past its last by more than idle."""
    gap = pd.Timedelta(idle)

    def run(key, frames, state):
        if state.hasTimedOut:
            started, n, xml = state.get
            state.remove()
            yield pd.DataFrame({"user_id": [key[0]], "started": [pd.Timestamp(started, unit="us")], "n": [n], "xml": [f"<user>{xml}</user>"]})
            return
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        started, n, xml = state.get if state.exists else (int(rows["ts"].iloc[0].value // 1000), 0, "")
        n, xml = n + len(rows), xml + "".join(f"<{k}/>" for k in rows["event_type"])
        state.update((started, n, xml))
        last = max(int(rows["ts"].max().value // 1_000_000), state.getCurrentWatermarkMs()) + int(gap.value // 1_000_000)
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs() + 1))

    kept = events.withWatermark("ts", late).groupBy("user_id")
    return kept.applyInPandasWithState(run, "user_id bigint, started timestamp, n bigint, xml string", "started bigint, n bigint, xml string", "append", "EventTimeTimeout")


def publish_batches(vg: ViewGrammar, events: DataFrame, view: str, sink: Callable[[DataFrame, int], None], checkpoint: str, recursive: bool = False) -> StreamingQuery:
    """Each micro-batch as a document of its own: the batch becomes the view's relation, is published, and goes to the sink with its number.

    A recursive view is refused unless it is asked for, as a batch may cut its recursion short.
    """
    if recursive_types(vg.dtd) and not recursive:
        raise StreamingRecursionError("a recursive view needs its whole instance: publish it batch by batch with recursive=True, or not on a stream")
    from ..evaluate import EvalOptions, publish

    def run(batch: DataFrame, number: int) -> None:
        batch.createOrReplaceTempView(view)
        sink(publish(vg, batch.sparkSession, EvalOptions(depth=30)), number)

    return events.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run_to_table(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """What a stream gives for all files that are there now, as a table of the session; for bounded results."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)
