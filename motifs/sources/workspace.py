"""Tables, and a place for intermediate ones."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Most buckets that Spark allows a table by default.
MOST_BUCKETS = 100_000
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def both(template: str) -> str:
    """A query template as it reads for DuckDB: tables by name."""
    for name in TABLES:
        template = template.replace("{" + name + "}", name)
    return template


def run(spark: SparkSession, sf_dir: str, template: str) -> DataFrame:
    """A query template over the tables of a folder: every {name} is read from its Parquet files."""
    used = {name: table(spark, sf_dir, name) for name in TABLES if "{" + name + "}" in template}
    text = template.replace("{", "{{").replace("}", "}}")
    for name in used:
        text = text.replace("{{" + name + "}}", "{" + name + "}")
    return spark.sql(text, **used)


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; where it is unset, a temporary one on a single machine, an error on a cluster."""
    if base := spark.sparkContext.getConf().get("spark.checkpoint.dir"):
        return base
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir has to name a folder that all executors share")
    return tempfile.mkdtemp(prefix="motifs-")


class Workspace:
    """Intermediate tables as Parquet in the folder of spark.checkpoint.dir that all executors share (a temporary one where unset)."""

    def __init__(self, spark: SparkSession):
        self.spark, self.base = spark, f"{shared_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"

    def keep(self, df: DataFrame) -> DataFrame:
        path = f"{self.base}/{uuid.uuid4().hex[:8]}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def place(self, df: DataFrame, key: str, parts: int) -> Placed:
        """Write rows into files by a hash of `key`, one file per bucket: the rows cross the network here and never again."""
        name = f"motifs_{uuid.uuid4().hex}"
        buckets = min(2 * parts, MOST_BUCKETS)
        rows = df.repartition(buckets, key).write.option("path", f"{self.base}/{name}")
        rows.bucketBy(buckets, key).saveAsTable(name)
        return Placed(self.spark, name)


class Placed:
    """A table in buckets: operators that group or join on its key read each bucket in place."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.name = spark, name

    def rows(self) -> DataFrame:
        return self.spark.table(self.name)

    def forget(self) -> None:
        """Take the name out of the catalog; the files are scratch of the workspace."""
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")
