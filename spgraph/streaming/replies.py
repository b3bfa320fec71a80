"""Streams over events: windows, duplicates, static joins, stateful predecessors and an incrementally merged reply matrix.

All queries take a streaming frame of the events' schema with ``ts`` as a
timestamp and return a streaming frame; :func:`drain` runs one to the end of its
present input and gives the result as a table.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from spgraph.sources.tables import schema
from spgraph.storage import new_path


def events(spark: SparkSession, sf_dir: str, watermark: str | None = "1 hour") -> DataFrame:
    """The events table as a stream of its files; ``ts`` in UTC, with a watermark unless None."""
    stream = spark.readStream.schema(schema("events")).parquet(f"{sf_dir}/events.parquet*")
    stream = stream.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("thread", F.get_json_object("props", "$.k").cast("int"))
    return stream.withWatermark("ts", watermark) if watermark else stream


def tumbling(stream: DataFrame, width: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(stream: DataFrame, width: str = "1 day", slide: str = "12 hours") -> DataFrame:
    return stream.groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    """Sessions of each user: start and number of events."""
    return stream.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), "user_id", "n")


def without_repeats(stream: DataFrame) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def with_acquaintances(stream: DataFrame, knows: DataFrame) -> DataFrame:
    """Events joined to how many people their author knows."""
    degree = knows.groupBy(F.col("i").alias("user_id")).agg(F.count("*").alias("degree"))
    return stream.join(degree, "user_id").select("event_id", "user_id", "degree")


#: Seconds of a span of time that :func:`interval_pairs` joins by.
SPAN = 3600


def interval_pairs(stream: DataFrame, within: int = 600) -> DataFrame:
    """Stream-stream join: events of one thread by different users, the second within so many seconds after the first.

    Besides the thread, events meet by spans of time, so that one is compared with
    those around it and not with its thread's whole state.  The second event is in
    one span; the first is in its own and, if the time allowed after it ends in the
    next, in that too, so each pair is found once.
    """
    span = max(SPAN, within)  # the time allowed then ends in the next span at the latest
    of = lambda ts: F.floor(F.unix_micros(ts) / F.lit(span * 1_000_000)).cast("long")
    later = F.col("ts") + F.make_dt_interval(secs=F.lit(within))
    a = stream.select(F.col("event_id").alias("e1"), F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("thread").alias("th1"), F.explode(F.array_distinct(F.array(of(F.col("ts")), of(later)))).alias("s1"))
    b = stream.select(F.col("event_id").alias("e2"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("thread").alias("th2"), of(F.col("ts")).alias("s2"))
    return a.join(b, F.expr(f"th1 = th2 AND s1 = s2 AND u1 <> u2 AND t2 > t1 AND t2 <= t1 + interval {within} seconds")).select("e1", "e2")


def previous_in_thread(stream: DataFrame) -> DataFrame:
    """``(event_id, previous, i, j)``: the event before in the thread, kept as state, and the authors of both; rows of one batch are put in order first.

    Arrives as is: an event older than the state's is answered with what the state holds.
    """

    def step(key, frames, state: GroupState):
        last, author = state.get if state.exists else (None, None)
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        ids = rows["event_id"].tolist()
        people = [None if pd.isna(x) else int(x) for x in rows["user_id"]]
        state.update((ids[-1], people[-1]))
        long = lambda x: pd.array(x, dtype="Int64")
        yield pd.DataFrame({"event_id": ids, "previous": long([last, *ids[:-1]]), "i": long(people), "j": long([author, *people[:-1]])})

    return stream.where("thread is not null").groupBy("thread").applyInPandasWithState(step, "event_id long, previous long, i long, j long", "last long, author long", "append", GroupStateTimeout.NoTimeout)


def reply_merge(path: str) -> Callable[[DataFrame, int], None]:
    """A sink for :func:`previous_in_thread` that adds each batch's replies, counted by author pair, to those at ``path``.

    A batch owns a folder named by its number, so a batch that is run again
    replaces its own counts and adds nothing twice.
    """

    def put(batch: DataFrame, number: int) -> None:
        replies = batch.where("previous is not null and i <> j")
        replies.groupBy("i", "j").agg(F.count("*").alias("x")).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return put


def merged_replies(spark: SparkSession, path: str) -> DataFrame:
    """``(i, j, x)``: the counts that :func:`reply_merge` has kept at ``path`` so far."""
    return spark.read.schema("i long, j long, x long, batch int").parquet(path).groupBy("i", "j").agg(F.sum("x").alias("x"))


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a streaming frame over its present input and return all it emitted (for complete and update: the last state of each row)."""
    spark = df.sparkSession
    out, at = new_path(spark, "stream"), new_path(spark, "progress")
    if mode == "append":
        q = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", at).trigger(availableNow=True).start()
    else:
        q = df.writeStream.outputMode(mode).foreachBatch(lambda batch, n: batch.write.mode("overwrite").parquet(out)).option("checkpointLocation", at).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)
