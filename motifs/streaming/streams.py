"""Events as a stream: windows, sessions, running support, transitions, mining per micro-batch."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import filter_round, partition
from ..sources import collections, workspace

STAMP = "yyyy-MM-dd HH:mm:ss"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table read as a stream of files with a fixed schema."""
    schema = workspace.table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 4).parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str) -> DataFrame:
    """Run a streaming query over all that is there. Results go to the shared folder; complete results of the last batch win."""
    spark = stream.sparkSession
    base = f"{workspace.shared_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"

    def put(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{base}/out" if mode == "complete" else f"{base}/out/batch={batch}")

    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True)
    writer.foreachBatch(put).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out").select(*stream.columns)


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = events(spark, sf_dir).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return drain(counts.select(F.date_format("window.start", STAMP).alias("start"), "event_type", "n"), "complete")


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = events(spark, sf_dir).groupBy(F.window("ts", "12 hours", "6 hours"), "event_type").agg(F.count("*").alias("n"))
    return drain(counts.select(F.date_format("window.start", STAMP).alias("start"), "event_type", "n"), "complete")


def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of a user with gaps under twelve hours: length and path of labels."""
    path = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))), lambda e: e.event_type), "-")
    got = events(spark, sf_dir).groupBy("user_id", F.session_window("ts", "12 hours")).agg(F.count("*").alias("n"), path.alias("path"))
    return drain(got.select("user_id", F.date_format("session_window.start", STAMP).alias("start"), "n", "path"), "complete")


def stream_edge_support(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running count of users per event type."""
    once = events(spark, sf_dir).withWatermark("ts", "400 days").dropDuplicates(["user_id", "event_type"])
    return drain(once.groupBy("event_type").agg(F.count("*").alias("users")), "complete")


def _last_event(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
    last = state.get if state.exists else (None,)
    kinds = [last[0], *rows["event_type"].tolist()]
    state.update((kinds[-1],))
    yield pd.DataFrame({"user_id": key[0], "before": kinds[:-1], "after": kinds[1:]}).dropna()


def stream_transition_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transitions between a user's consecutive events, the last event kept as state between batches."""
    got = events(spark, sf_dir).select("user_id", "event_id", "ts", "event_type").groupBy("user_id").applyInPandasWithState(
        _last_event, "user_id long, before string, after string", "kind string", "append", GroupStateTimeout.NoTimeout,
    )
    return drain(got, "append").groupBy("before", "after").agg(F.count("*").alias("n"))


def stream_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within twelve hours after an error of the same user."""
    e = events(spark, sf_dir).withWatermark("ts", "1 hour")
    errors = e.where("event_type = 'error'").select(F.col("user_id").alias("u"), F.col("event_id").alias("error_id"), F.col("ts").alias("t"))
    bought = events(spark, sf_dir).withWatermark("ts", "1 hour").where("event_type = 'purchase'").select("user_id", "event_id", "ts")
    return drain(errors.join(bought, F.expr("u = user_id AND ts > t AND ts <= t + INTERVAL 12 HOURS")).select("error_id", F.col("event_id").alias("purchase_id")), "append")


def stream_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream joined with a static table of users' first event types."""
    first = workspace.table(spark, sf_dir, "events").groupBy("user_id").agg(F.min_by("event_type", F.struct("ts", "event_id")).alias("first_type"))
    return drain(events(spark, sf_dir).join(first, "user_id").groupBy("first_type", "event_type").agg(F.count("*").alias("n")), "complete")


def stream_mine(spark: SparkSession, sf_dir: str, theta: str = "0.1") -> DataFrame:
    """Every micro-batch of sessions is one more partition of the filter round; reports are kept by batch, the bound is taken over all."""
    space = workspace.Workspace(spark)
    data = collections.collection(spark, sf_dir, "session")
    source = f"{space.base}/in"
    data.graphs.repartition(4).write.parquet(source)
    stream = spark.readStream.schema(data.graphs.schema).option("maxFilesPerTrigger", 1).parquet(source)
    sizes: dict[int, int] = {}

    def mine_batch(df: DataFrame, batch: int) -> None:
        kept = df.withColumn("pid", F.lit(batch))
        one = partition.sizes(kept, batch + 1, theta, None)
        sizes[batch] = one.n[batch]
        filter_round.map_reports(kept, one, "winners", max_edges=2).write.mode("overwrite").parquet(f"{space.base}/reports/batch={batch}")

    stream.writeStream.option("checkpointLocation", f"{space.base}/state").trigger(availableNow=True).foreachBatch(mine_batch).start().awaitTermination()
    n = [sizes[i] for i in sorted(sizes)]
    from ..functions import stats

    all_ = partition.Sizes(n, [stats.min_count(theta, x) for x in n], [stats.cap(theta, x) for x in n], [stats.min_count(theta, x) for x in n], theta)
    reports = spark.read.schema(filter_round.REPORT).parquet(*[f"{space.base}/reports/batch={i}" for i in sorted(sizes)])
    got = filter_round.bound(reports, all_, stats.min_count(theta, sum(n)))
    return got.select(F.hex("code").alias("code"), "n_edges", "known_sum", "n_reporters", "upper", "settled")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (stream_tumbling, stream_sliding, stream_sessions, stream_edge_support, stream_transition_state, stream_interval_join, stream_static, stream_mine)}


def oracle_sql() -> dict[str, str]:
    return {
        "stream_tumbling": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1, 2",
        "stream_sliding": "SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, event_type, CAST(count(*) AS BIGINT) AS n FROM (SELECT event_type, unnest([b, b - INTERVAL 6 HOUR]) AS s FROM (SELECT event_type, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2000-01-01') AS b FROM events)) q GROUP BY 1, 2",
        "stream_sessions": "WITH a AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 12 HOUR THEN 0 ELSE 1 END AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), b AS (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM a) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, CAST(count(*) AS BIGINT) AS n, string_agg(event_type, '-' ORDER BY ts, event_id) AS path FROM b GROUP BY user_id, s",
        "stream_edge_support": "SELECT event_type, CAST(count(DISTINCT user_id) AS BIGINT) AS users FROM events GROUP BY event_type",
        "stream_transition_state": "SELECT before, after, CAST(count(*) AS BIGINT) AS n FROM (SELECT lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before, event_type AS after FROM events) q WHERE before IS NOT NULL GROUP BY before, after",
        "stream_interval_join": "SELECT e.event_id AS error_id, p.event_id AS purchase_id FROM events e JOIN events p ON e.user_id = p.user_id AND p.ts > e.ts AND p.ts <= e.ts + INTERVAL 12 HOUR AND e.event_type = 'error' AND p.event_type = 'purchase'",
        "stream_static": "WITH f AS (SELECT user_id, min_by(event_type, (ts, event_id)) AS first_type FROM events GROUP BY user_id) SELECT first_type, event_type, CAST(count(*) AS BIGINT) AS n FROM events JOIN f USING (user_id) GROUP BY 1, 2",
    }
