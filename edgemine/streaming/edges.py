"""Growing graphs: edges from an event stream, windows over their arrival, incremental seed counts.

Every query runs the stream to its end (``availableNow``) over the event files and returns what the sink holds.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgemine.session import shared_root, shipped, table

LATE = "30 minutes"


def _stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a file stream, with a timestamp that watermarks accept."""
    shipped(spark)
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    events = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")
    return events.select("event_id", "user_id", "event_type", "value", F.col("ts").cast("timestamp").alias("ts"))


def _ended(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream to its end into Parquet in the shared folder and read it."""
    spark, place = df.sparkSession, f"{shared_root(df.sparkSession)}/stream-{uuid.uuid4().hex}"
    writer = df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{place}/state")
    writer.format("parquet").option("path", f"{place}/out").start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{place}/out")


def _final(df: DataFrame) -> DataFrame:
    """The last complete result of an aggregate that no watermark closes."""
    spark, place = df.sparkSession, f"{shared_root(df.sparkSession)}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{place}/out")

    df.writeStream.outputMode("complete").trigger(availableNow=True).option("checkpointLocation", f"{place}/state").foreachBatch(keep).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{place}/out")


def _windowed(events: DataFrame, window) -> DataFrame:
    out = events.groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.unix_micros("w.start").alias("start_us"), "event_type", "n")


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _final(_windowed(_stream(spark, sf_dir), F.window("ts", "6 hours")))


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _final(_windowed(_stream(spark, sf_dir), F.window("ts", "6 hours", "3 hours")))


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Session windows of a user with a gap of eight hours, as closed by the end of the stream."""
    w = F.session_window("ts", "8 hours")
    events = _stream(spark, sf_dir).groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return _final(events.select("user_id", F.unix_micros("w.start").alias("start_us"), "n"))


def stream_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows that the watermark closed, in append mode; events later than it would be left out and counted by Spark's progress."""
    return _ended(_windowed(_stream(spark, sf_dir).withWatermark("ts", LATE), F.window("ts", "6 hours")))


def stream_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """New edges between consecutive events of a user, from state that holds each user's last event."""
    return _ended(_edge_stream(spark, sf_dir))


def _edge_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges as they arise.  A batch is put in order; an event older than its user's last one of an earlier batch is an error, not a wrong edge."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def link(key, frames, state):
        last_at, last_id, last_type = state.get if state.exists else (None, None, None)
        rows = pd.concat(list(frames)).sort_values(["at", "event_id"])
        out = []
        for at, event_id, event_type in zip(rows["at"], rows["event_id"], rows["event_type"], strict=True):
            if last_id is not None:
                if (at, event_id) < (last_at, last_id):
                    raise ValueError(f"event {event_id} came after a later one of its user")
                out.append((int(event_id), int(last_id), *sorted((last_type, event_type))))
            last_at, last_id, last_type = int(at), int(event_id), event_type
        state.update((last_at, last_id, last_type))
        yield pd.DataFrame(out, columns=["eid", "src", "la", "lb"])

    grouped = _stream(spark, sf_dir).select("event_id", "user_id", "event_type", F.unix_micros("ts").alias("at")).groupBy("user_id")
    return grouped.applyInPandasWithState(link, "eid long, src long, la string, lb string", "last_at long, last_id long, last_type string", "append", GroupStateTimeout.NoTimeout)


def stream_seed_support(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seed supports kept up to date as edges arrive: the edges of one stream are the files of a second, whose batches are added to the stored counts."""
    root = f"{shared_root(spark)}/seeds-{uuid.uuid4().hex}"
    edges = _edge_stream(spark, sf_dir)
    edges.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{root}/edge-state").format("parquet").option("path", f"{root}/edges").start().awaitTermination()
    arriving = spark.readStream.schema(edges.schema).option("maxFilesPerTrigger", 2).parquet(f"{root}/edges")
    return counted(arriving, f"{root}/counts")


def counted(edges: DataFrame, place: str) -> DataFrame:
    """Counts by edge type of a stream run to its end; every batch adds to the last version and writes its own, so a batch that is run again overwrites itself alone."""
    spark, schema = edges.sparkSession, "la string, lb string, support bigint"
    done: list[int] = []

    def add(batch: DataFrame, n: int) -> None:
        counts = batch.groupBy("la", "lb").agg(F.count(F.lit(1)).alias("support"))
        if n:
            counts = counts.unionByName(batch.sparkSession.read.schema(schema).parquet(f"{place}/v{n - 1}")).groupBy("la", "lb").agg(F.sum("support").alias("support"))
        counts.write.mode("overwrite").parquet(f"{place}/v{n}")
        done.append(n)

    edges.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{place}/state").foreachBatch(add).start().awaitTermination()
    if not done:
        return spark.createDataFrame([], schema)
    return spark.read.schema(schema).parquet(f"{place}/v{max(done)}")


def stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks joined with purchases of the same user within two hours after: an interval join of two streams."""
    a = _stream(spark, sf_dir).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("u"), F.col("ts").alias("t")).withWatermark("t", LATE)
    b = _stream(spark, sf_dir).where("event_type = 'purchase'").select("event_id", "user_id", "ts").withWatermark("ts", LATE)
    met = a.join(b, F.expr("u = user_id AND ts > t AND ts <= t + INTERVAL 2 HOURS"))
    return _ended(met.select("click_id", F.col("event_id").alias("purchase_id")))


CHAIN = "(SELECT *, lag(event_id) OVER w AS p, lag(event_type) OVER w AS pt, lag(ts) OVER w AS before FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))"
SQL = {
    "stream_tumbling": "SELECT CAST((epoch_us(ts) // 21600000000) * 21600000000 AS BIGINT) AS start_us, event_type, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding": "SELECT CAST((epoch_us(ts) // 10800000000 - k) * 10800000000 AS BIGINT) AS start_us, event_type, count(*) AS n FROM events, (VALUES (0), (1)) t(k) GROUP BY ALL",
    "stream_late": """SELECT CAST((epoch_us(ts) // 21600000000) * 21600000000 AS BIGINT) AS start_us, event_type, count(*) AS n FROM events
GROUP BY ALL HAVING (epoch_us(any_value(ts)) // 21600000000 + 1) * 21600000000 <= (SELECT max(epoch_us(ts)) FROM events) - 1800000000""",
    "stream_session": f"""SELECT user_id, min(epoch_us(ts)) AS start_us, count(*) AS n FROM (
  SELECT *, sum(CASE WHEN before IS NULL OR ts >= before + INTERVAL 8 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM {CHAIN}) GROUP BY user_id, s""",
    "stream_edges": f"SELECT event_id AS eid, p AS src, least(pt, event_type) AS la, greatest(pt, event_type) AS lb FROM {CHAIN} WHERE p IS NOT NULL",
    "stream_seed_support": f"SELECT least(pt, event_type) AS la, greatest(pt, event_type) AS lb, count(*) AS support FROM {CHAIN} WHERE p IS NOT NULL GROUP BY ALL",
    "stream_join": "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
}


def queries() -> dict[str, Callable]:
    return {q.__name__: q for q in (stream_tumbling, stream_sliding, stream_session, stream_late, stream_edges, stream_seed_support, stream_join)}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
