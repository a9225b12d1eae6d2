"""Query streams against a static index, and graphs from event streams.

Every stream here is drained with ``availableNow`` into a table that batch SQL can check.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopreach.operators import query as q
from hopreach.operators import workload
from hopreach.operators.index import HopIndex

Query = Callable[[SparkSession, str], DataFrame]


def _folder(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._conf.get("spark.checkpoint.dir") or "/tmp/hopreach"
    return f"{base.rstrip('/')}/stream-{uuid.uuid4().hex}"


def events(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events table as a file stream."""
    path = f"{sf_dir}/events.parquet"
    stream = spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", files)
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    if at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory():
        return stream.parquet(path)
    return stream.option("pathGlobFilter", "events.parquet").parquet(sf_dir)  # file streams read folders


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """The rows of a stream once it has read all there is."""
    spark, at = stream.sparkSession, _folder(stream.sparkSession)
    if mode == "append":
        stream.writeStream.format("parquet").option("path", f"{at}/rows").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{at}/rows")
    table = []

    def last(batch: DataFrame, _: int) -> None:
        path = f"{at}/rows-{len(table)}"
        batch.write.parquet(path)
        table.append(path)

    stream.writeStream.outputMode(mode).foreachBatch(last).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(table[-1])


def answer_stream(queries: DataFrame, index: HopIndex, path: str, checkpoint: str) -> None:
    """Answer a stream of (qid, u, v, k) batch by batch; a batch is rewritten whole if it is tried again."""

    def one(batch: DataFrame, number: int) -> None:
        q.answer(batch.select("qid", "u", "v", "k"), index).select("qid", "u", "v", "k", "reachable").write.mode("overwrite").parquet(f"{path}/batch={number}")

    queries.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def stream_answers(s: SparkSession, d: str) -> DataFrame:
    from hopreach.queries import index_of

    ix, at = index_of(s, d, "g7"), _folder(s)
    workload.fixed_k(s, ix.meta["vertices"], 4).repartition(2).write.parquet(f"{at}/in")
    rows = s.readStream.schema("qid long, u long, v long, k int").option("maxFilesPerTrigger", 1).parquet(f"{at}/in")
    answer_stream(rows, ix, f"{at}/out", f"{at}/state")
    return s.read.schema("qid long, u long, v long, k int, reachable boolean, batch int").parquet(f"{at}/out").drop("batch")


def stream_tumbling(s: SparkSession, d: str) -> DataFrame:
    counted = events(s, d).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return drained(counted, "complete").select(F.unix_timestamp(F.col("window.start").cast("timestamp")).alias("start"), "event_type", "n")


def stream_sliding(s: SparkSession, d: str) -> DataFrame:
    counted = events(s, d).groupBy(F.window("ts", "1 hour", "15 minutes")).agg(F.count("*").alias("n"))
    return drained(counted, "complete").select(F.unix_timestamp(F.col("window.start").cast("timestamp")).alias("start"), "n")


def stream_sessions(s: SparkSession, d: str) -> DataFrame:
    """Sessions of each user with gaps under 30 minutes."""
    timed = events(s, d).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "10 minutes")
    counted = timed.groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n"))
    return drained(counted, "complete").select("user_id", "n").groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


def stream_dedupe(s: SparkSession, d: str) -> DataFrame:
    return drained(events(s, d).select("user_id", "event_type").dropDuplicates())


def stream_counters(s: SparkSession, d: str) -> DataFrame:
    return drained(events(s, d).groupBy("event_type").agg(F.count("*").alias("n")), "complete")


def stream_edges(s: SparkSession, d: str) -> DataFrame:
    """How often events of two types follow each other for a user, kept by a stateful operator
    that holds the last event of each user."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    from hopreach.shipping import ship

    ship(s)

    def follow(key, frames, state):
        kept = state.get if state.exists else (None, None)
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        kinds = [kept[0], *rows.event_type.tolist()]
        state.update((kinds[-1], int(rows.event_id.iloc[-1])))
        yield pd.DataFrame([(int(key[0]), a, b) for a, b in zip(kinds, kinds[1:], strict=False) if a is not None], columns=["user_id", "src", "dst"])

    stream = events(s, d).select("user_id", "ts", "event_id", "event_type").groupBy("user_id").applyInPandasWithState(follow, "user_id long, src string, dst string", "kind string, event_id long", "append", GroupStateTimeout.NoTimeout)
    return drained(stream).groupBy("src", "dst").agg(F.count("*").alias("n"))


def stream_snapshot_index(s: SparkSession, d: str) -> DataFrame:
    """Each finished day of events becomes a graph of its own: vertices and edges of each snapshot."""
    at = _folder(s)

    def snapshot(batch: DataFrame, number: int) -> None:
        from pyspark.sql import Window

        by = Window.partitionBy(F.to_date("ts"), "event_type").orderBy("ts", "event_id")
        edges = batch.withColumns({"day": F.to_date("ts"), "dst": F.lead("user_id").over(by)}).where("dst is not null and dst != user_id").select("day", F.col("user_id").alias("src"), "dst").distinct()
        edges.write.mode("overwrite").parquet(f"{at}/rows/snapshot={number}")

    events(s, d).writeStream.foreachBatch(snapshot).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
    edges = s.read.schema("day date, src long, dst long, snapshot int").parquet(f"{at}/rows")
    return edges.groupBy(F.col("day").cast("string").alias("day")).agg(F.count("*").alias("edges"))


def stream_interval_join(s: SparkSession, d: str) -> DataFrame:
    """Errors followed within an hour by a purchase of the same user."""
    timed = events(s, d).withColumn("ts", F.col("ts").cast("timestamp"))
    a = timed.where("event_type = 'error'").select(F.col("user_id").alias("u"), F.col("ts").alias("ta"), F.col("event_id").alias("a")).withWatermark("ta", "10 minutes")
    b = timed.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("tb"), F.col("event_id").alias("b")).withWatermark("tb", "10 minutes")
    return drained(a.join(b, F.expr("u = user_id and tb > ta and tb <= ta + interval 1 hour"))).select("a", "b")


def stream_late_rows(s: SparkSession, d: str) -> DataFrame:
    """Rows that a 10-minute watermark lets through in one pass, by type: none is late when all come at once."""
    timed = events(s, d).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "10 minutes")
    return drained(timed.groupBy("event_type", F.window("ts", "1 day")).agg(F.count("*").alias("n")), "complete").groupBy("event_type").agg(F.sum("n").alias("n"))


_DAY = "date_trunc('day', ts)::DATE"


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in (stream_answers, stream_tumbling, stream_sliding, stream_sessions, stream_dedupe, stream_counters, stream_edges, stream_snapshot_index, stream_interval_join, stream_late_rows)}


def oracle_sql() -> dict[str, str]:
    from hopreach import oracles as o

    return {
        "stream_answers": o.answers("g7", 4),
        "stream_tumbling": "SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS start, event_type, count(*) AS n FROM events GROUP BY ALL",
        "stream_sliding": "SELECT epoch(s)::BIGINT AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 15 MINUTE, ts) - x * INTERVAL 15 MINUTE AS s FROM events, range(4) r(x)) GROUP BY s",
        "stream_sessions": "SELECT user_id, count(*) FILTER (p IS NULL OR ts >= p + INTERVAL 30 MINUTE) AS sessions, count(*)::BIGINT AS events FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events) GROUP BY user_id",
        "stream_dedupe": "SELECT DISTINCT user_id, event_type FROM events",
        "stream_counters": "SELECT event_type, count(*) AS n FROM events GROUP BY event_type",
        "stream_edges": "SELECT src, dst, count(*) AS n FROM (SELECT lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS src, event_type AS dst FROM events) WHERE src IS NOT NULL GROUP BY src, dst",
        "stream_snapshot_index": f"SELECT day::VARCHAR AS day, count(*) AS edges FROM (SELECT DISTINCT day, src, dst FROM (SELECT {_DAY} AS day, user_id AS src, lead(user_id) OVER (PARTITION BY {_DAY}, event_type ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND dst <> src) GROUP BY day",
        "stream_interval_join": "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
        "stream_late_rows": "SELECT event_type, count(*)::BIGINT AS n FROM events GROUP BY event_type",
    }
