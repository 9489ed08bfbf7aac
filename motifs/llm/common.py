"""Shared helpers: scratch tables in the cluster's shared folder, word splitting, hashing, components."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of anything but blank, tab, line feed, vertical tab, form feed, carriage return.
WORD = r"[^\x20\x09-\x0D]+"
#: Most buckets that Spark allows a table by default.
MOST_BUCKETS = 100_000


def words_of(text: str | None) -> list[bytes]:
    """The words of a text in order as UTF-8 (bytes.split() knows exactly these six blanks); none for a null or blank text."""
    return text.encode("utf-8", "surrogatepass").split() if isinstance(text, str) else []


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; where it is unset, a temporary one on a single machine, an error on a cluster."""
    if base := spark.sparkContext.getConf().get("spark.checkpoint.dir"):
        return base
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir has to name a folder that all executors share")
    return tempfile.mkdtemp(prefix="motifs-")


class Scratch:
    """Intermediate tables as Parquet in the folder of spark.checkpoint.dir, which all executors share.

    Written tables cut the lineage and survive lost executors. Where the setting is unset (tests on one
    machine) a temporary folder stands in.
    """

    #: Where not None, a list that new instances join, so that a caller can clean up after an operator.
    made: list[Scratch] | None = None

    def __init__(self, spark: SparkSession):
        self.spark, self.base = spark, f"{shared_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"
        if Scratch.made is not None:
            Scratch.made.append(self)

    def keep(self, df: DataFrame) -> DataFrame:
        path = f"{self.base}/{uuid.uuid4().hex[:8]}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    def keep_dealt(self, df: DataFrame, key: str) -> DataFrame:
        """A kept table in buckets by a hash of `key`: what groups or joins by it later reads each bucket in place.

        The name that Spark needs to write buckets leaves the catalog at once; the files stay with the others.
        """
        buckets, name = min(salt_partitions(self.spark), MOST_BUCKETS), f"scratch_{uuid.uuid4().hex}"
        path = f"{self.base}/{name}"
        df.repartition(buckets, key).write.option("path", path).bucketBy(buckets, key).saveAsTable(name)
        out = self.spark.table(name)
        self.spark.sql(f"DROP TABLE {name}")
        out._scratch_path = path
        return out

    def drop(self, *tables: DataFrame) -> None:
        """Delete tables that nothing reads any more."""
        for t in tables:
            if path := getattr(t, "_scratch_path", None):
                self._delete(path)

    def drop_all(self) -> None:
        self._delete(self.base)

    def _delete(self, path: str) -> None:
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(p, True)


def settle() -> None:
    """Give memory that is free back to the system: a worker lives on after its task, beside those of other stages."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # not this C library
        pass


class WordHash(dict):
    """word -> 64-bit hash; forgets everything when it holds `most` words, so memory stays bounded."""

    def __init__(self, most: int = 300_000):
        super().__init__()
        self.most = most

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h

    def array(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


def by_size(batch: pd.DataFrame, column: str, most: int) -> Iterator[pd.DataFrame]:
    """Runs of a batch's rows whose texts have about `most` characters together, at least one row each."""
    run = batch[column].str.len().fillna(0).cumsum().to_numpy().astype(np.int64) // most if len(batch) else np.zeros(0, np.int64)
    for at in np.split(np.arange(len(batch)), np.flatnonzero(np.diff(run)) + 1):
        if len(at):
            yield batch.iloc[at[0] : at[-1] + 1]


def mixed(x: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit values (two rounds of xor-shift and odd multiplication)."""
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xC2B2AE3D27D4EB4F)
    return x ^ (x >> np.uint64(32))


def unit(*cols, seed: int = 0):
    """A reproducible uniform value in (0, 1) for a row, from a hash of the columns."""
    bits = F.shiftrightunsigned(F.xxhash64(*cols, F.lit(seed)), 12)
    return (bits.cast("double") + F.lit(0.5)) * F.lit(2.0**-52)


def salt_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def components(scratch: Scratch, links: DataFrame, a: str = "a", b: str = "b", rounds: int = 60) -> DataFrame:
    """(node, root): for each node of `links` the smallest node it can reach.

    Alternating stars: each node ties its larger neighbours to its smallest neighbour, then the edges are
    turned over and tied again, until no edge changes. Per step there is one pre-aggregated minimum and one
    join whose two sides both come straight from an exchange, so that a hub is split by skew handling. Links
    never leave the executors; only two numbers per round reach the driver. An empty input gives no rows.
    """
    edges = scratch.keep(
        links.where(F.col(a) != F.col(b))
        .select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct()
    )
    before = None
    for _ in range(rounds):
        both = edges.select("u", "v").unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = scratch.keep(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")))
        # larger neighbours of u go to m(u)
        large = scratch.keep(
            edges.select(F.col("v").alias("u"), F.col("u").alias("w")).join(low, "u")
            .select(F.col("w").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        )
        # smaller neighbours of u, and u itself, go to the smallest of them
        least = scratch.keep(large.groupBy("u").agg(F.min("v").alias("m")))
        small = scratch.keep(
            large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v")
            .unionAll(least.select("u", F.col("m").alias("v"))).distinct()
        )
        scratch.drop(edges, low, large, least)
        edges = small
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(now) == before:
            break
        before = tuple(now)
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).unionAll(
        edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    )
