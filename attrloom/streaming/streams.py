"""Streams: registrations, feedback, and the event operators around them.

Every query below writes a bounded replay of a file source (``availableNow``) to a table in the shared folder and reads
it back, so the same code serves a running stream.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from attrloom.shared import shared_dir


def replayed(stream: DataFrame, spark: SparkSession, mode: str = "append", query_name: str = "q") -> DataFrame:
    """Runs a stream over what is there and gives its rows. Results are files of batches; complete mode keeps the last."""
    base = f"{shared_dir(spark)}/s-{uuid.uuid4().hex}"
    schema = stream.schema

    def write(batch: DataFrame, batch_id: int) -> None:
        # a batch that runs again after a failure writes the same folder
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={batch_id:09d}")

    q = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    if q.exception():
        raise RuntimeError(str(q.exception()))
    df = spark.read.schema(schema.add("batch", "string") if "batch" not in schema.names else schema).parquet(f"{base}/out")
    if mode == "complete":
        last = df.agg(F.max("batch")).first()[0]
        df = df.where(F.col("batch") == last)
    return df.drop("batch")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a stream of files, with event time as an instant."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    source = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", 1).parquet(sf_dir)
    return source.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(s, d):
    e = events(s, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total"))
    return replayed(e, s, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n", "total")


def sliding(s, d):
    e = events(s, d).groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n"))
    return replayed(e, s, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


def sessions(s, d):
    e = events(s, d).groupBy(F.session_window("ts", "12 hours"), "user_id").agg(F.count("*").alias("n"))
    return replayed(e, s, "complete").select("user_id", F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("began"), "n")


def deduplicated(s, d):
    twice = events(s, d).select("event_id", "ts", F.explode(F.array(F.lit(0), F.lit(1))).alias("copy")).withWatermark("ts", "1 hour")
    return replayed(twice.dropDuplicatesWithinWatermark(["event_id"]), s).select("event_id")


def joined_static(s, d):
    """Events with their customer: the static side is read anew in each batch."""
    c = s.read.parquet(f"{d}/customer.parquet").select("c_custkey", "c_mktsegment")
    e = events(s, d)
    return replayed(e.join(c, e["user_id"] == c["c_custkey"]).select("event_id", "c_mktsegment"), s)


def joined_streams(s, d):
    """Signups with the same user's purchases within a day after them; both sides' state ends by the watermark."""
    a = events(s, d).where("event_type = 'signup'").select(F.col("event_id").alias("signup"), F.col("user_id").alias("u"), F.col("ts").alias("t")).withWatermark("t", "1 hour")
    b = events(s, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", "ts").withWatermark("ts", "1 hour")
    j = a.join(b, F.expr("u = user_id AND ts >= t AND ts <= t + INTERVAL 1 DAY"))
    return replayed(j.select("signup", "purchase"), s)


class SlidingLog(StatefulProcessor):
    """Keeps the last ``window`` marks of a view and repeats them ``times`` in all: the replay of a feedback log."""

    def __init__(self, window: int = 10) -> None:
        self.window = window

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.log = handle.getListState("log", "step long, query_id string")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        kept = [tuple(x) for x in self.log.get()] if self.log.exists() else []
        for pdf in rows:
            kept += [(int(a), b) for a, b in zip(pdf["step"], pdf["query_id"], strict=True)]
        kept = sorted(kept)[-self.window :]
        self.log.put(kept)
        yield pd.DataFrame({"view_id": [key[0]] * len(kept), "step": [a for a, _ in kept], "query_id": [b for _, b in kept]})

    def close(self) -> None:
        pass


def feedback_log(s, d):
    """Marks as a stream, each view's sliding log of ten held as state: the events of a kind stand for a view's marks."""
    marks = events(s, d).select(F.col("event_type").alias("view_id"), F.col("event_id").alias("step"), F.col("user_id").cast("string").alias("query_id"))
    key = "spark.sql.streaming.stateStore.providerClass"
    before = s.conf.get(key, None)
    s.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        out = marks.groupBy("view_id").transformWithStateInPandas(SlidingLog(10), "view_id string, step long, query_id string", "Append", "None")
        return replayed(out, s)
    finally:
        if before is None:
            s.conf.unset(key)
        else:
            s.conf.set(key, before)


def register_sources(spark: SparkSession, folder: str, on_source: Callable[[str, str, str], None]) -> int:
    """Registrations ``(source, path, format, ts)`` that arrive as JSON files, each once: repeated ones are dropped, and a
    batch that runs again meets sources that are known. There is one writer. Returns the number of sources."""
    known: set[str] = set()

    def write(batch: DataFrame, _: int) -> None:
        for r in batch.orderBy("ts", "source").collect():  # metadata-sized
            if r["source"] not in known:
                known.add(r["source"])
                on_source(r["source"], r["path"], r["format"])

    stream = spark.readStream.schema("source string, path string, format string, ts timestamp").json(folder)
    stream = stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["source"])
    q = stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{shared_dir(spark)}/r-{uuid.uuid4().hex}").trigger(availableNow=True).start()
    q.awaitTermination()
    return len(known)


def feedback_stream(spark: SparkSession, folder: str, on_mark: Callable[[dict], None]) -> int:
    """Marks that arrive as JSON files, to one learner in the order of their steps; a step that comes again is passed over."""
    done: set[int] = set()

    def write(batch: DataFrame, _: int) -> None:
        for r in batch.orderBy("step").collect():  # one user's marks
            if r["step"] not in done:
                done.add(r["step"])
                on_mark(r.asDict())

    stream = spark.readStream.schema("step long, view_id string, kind string, query_id string, other_query_id string, ts timestamp").json(folder)
    q = stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{shared_dir(spark)}/f-{uuid.uuid4().hex}").trigger(availableNow=True).start()
    q.awaitTermination()
    return len(done)


QUERIES = {
    "stream_tumbling": tumbling,
    "stream_sliding": sliding,
    "stream_sessions": sessions,
    "stream_deduplicated": deduplicated,
    "stream_static_join": joined_static,
    "stream_stream_join": joined_streams,
    "stream_feedback_log": feedback_log,
}
ORACLE = {
    "stream_tumbling": "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY 1, 2",
    "stream_sliding": "SELECT strftime(d, '%Y-%m-%d') AS day, count(*) AS n FROM (SELECT unnest([ts::DATE, ts::DATE - 1]) AS d FROM events) GROUP BY 1",
    "stream_sessions": """WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 12 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
      s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS began, count(*) AS n FROM s GROUP BY user_id, k""",
    "stream_deduplicated": "SELECT event_id FROM events",
    "stream_static_join": "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey",
    "stream_stream_join": "SELECT a.event_id AS signup, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'signup' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY",
    "stream_feedback_log": "SELECT event_type AS view_id, event_id AS step, CAST(user_id AS VARCHAR) AS query_id FROM events QUALIFY row_number() OVER (PARTITION BY event_type ORDER BY event_id DESC) <= 10",
}
