"""Late and repeated events."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import workspace


def stream_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events per type where the second half of the time comes twice and the first half comes again at the end.

    Three loads are read one after the other with one checkpoint. Repeats within the watermark are dropped by
    id; what is older than the watermark when it comes is dropped as late. So every event counts once.
    """
    space = workspace.Workspace(spark)
    source, out = f"{space.base}/in", f"{space.base}/out"
    rows = workspace.table(spark, sf_dir, "events").select("event_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    mid = rows.agg(F.timestamp_seconds((F.min(F.unix_timestamp("ts")) + F.max(F.unix_timestamp("ts"))) / 2)).first()[0]
    early, later = rows.where(F.col("ts") < F.lit(mid)), rows.where(F.col("ts") >= F.lit(mid))

    def put(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{out}/batch={batch}")

    for load in (early, later.unionAll(later), early):
        load.write.mode("append").parquet(source)
        stream = spark.readStream.schema(rows.schema).parquet(source).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])
        stream.writeStream.option("checkpointLocation", f"{space.base}/state").trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    kept = spark.read.schema(rows.schema).parquet(out)
    return kept.groupBy("event_type").agg(F.count("*").alias("n"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (stream_late,)}


def oracle_sql() -> dict[str, str]:
    return {
        "stream_late": "SELECT event_type, CAST(count(DISTINCT event_id) AS BIGINT) AS n FROM events GROUP BY event_type",
    }
