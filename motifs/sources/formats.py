"""Reading and writing graph collections: transaction text, long-form CSV and JSON, nested Parquet and ORC, results."""

from __future__ import annotations

import io
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage
from pyspark.sql.types import StructType

GRAPH = "graph_id long, v_labels array<int>, edges array<struct<u:int,v:int,l:int>>"
#: Bytes of a file that one task of the data source reads.
RANGE_BYTES = 64 << 20
EDGE = "graph_id long, u int, v int, label string, _bad string"


def read_transactions(spark: SparkSession, path: str) -> DataFrame:
    """GRAPH rows from text blocks `t # id`, `v index label`, `e u v label`.

    One record per block through a separator of several characters, so files stay splittable and no file is
    read whole. Labels are numbers; vertices come in the order of their index.
    """
    # the first block keeps its leading "t ", the last one its newline
    blocks = spark.read.option("lineSep", "\nt ").text(path).select(F.split(F.regexp_replace("value", "^t ", ""), "\n").alias("lines"))
    words = blocks.select(F.transform("lines", lambda s: F.split(F.trim(s), " +")).alias("w"))
    kind = lambda k: F.filter("w", lambda x: F.get(x, F.lit(0)) == k)
    num = lambda x, i: F.get(x, F.lit(i)).cast("int")
    vs = F.array_sort(F.transform(kind("v"), lambda x: F.struct(num(x, 1).alias("i"), num(x, 2).alias("l"))))
    es = F.transform(kind("e"), lambda x: F.struct(F.least(num(x, 1), num(x, 2)).alias("u"), F.greatest(num(x, 1), num(x, 2)).alias("v"), num(x, 3).alias("l")))
    head = F.element_at(F.get("w", F.lit(0)), -1).cast("long")
    return words.where(F.size("w") > 0).select(head.alias("graph_id"), F.transform(vs, lambda v: v.l).alias("v_labels"), F.array_sort(es).alias("edges")).where("graph_id IS NOT NULL")


def transaction_text(graphs: DataFrame) -> DataFrame:
    """One text value per graph in transaction form."""
    vs = F.transform("v_labels", lambda l, i: F.concat_ws(" ", F.lit("v"), i, l))
    es = F.transform("edges", lambda e: F.concat_ws(" ", F.lit("e"), e.u, e.v, e.l))
    return graphs.select(F.array_join(F.concat(F.array(F.concat(F.lit("t # "), F.col("graph_id").cast("string"))), vs, es), "\n").alias("value"))


def write_transactions(graphs: DataFrame, path: str) -> None:
    transaction_text(graphs).write.text(path)


def read_edge_lists(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """Long-form edges with a fixed schema; rows that do not fit keep their text in `_bad`."""
    reader = spark.read.schema(EDGE).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad")
    return (reader.option("header", True).csv(path) if kind == "csv" else reader.json(path))


def read_graphs(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    return spark.read.schema(GRAPH).format(kind).load(path)


def write_graphs(graphs_p: DataFrame, path: str, block: int = 16) -> None:
    """Graphs with pid, in directories of `block` partitions each, so that a round can read some of them."""
    graphs_p.withColumn("pid_block", F.floor(F.col("pid") / block).cast("int")).repartition("pid_block").sortWithinPartitions("pid").write.partitionBy("pid_block").parquet(path)


def write_bucketed(graphs_p: DataFrame, name: str, buckets: int) -> None:
    """A table bucketed by pid: later joins on pid move no graphs."""
    graphs_p.write.bucketBy(buckets, "pid").sortBy("graph_id").saveAsTable(name)


def write_result(result: DataFrame, path: str, text: bool = False) -> None:
    (result.withColumn("code", F.hex("code")).write.json(path) if text else result.write.parquet(path))


def _place(path: str):
    """File system and path of a location; without a scheme it is a folder that all machines mount."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path)


class _Range(InputPartition):
    """A stretch of bytes of one file; the graphs whose first line starts in it belong to it."""

    def __init__(self, path: str, start: int, end: int):
        super().__init__(path)
        self.start, self.end = start, end


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.paths = [p.rstrip("/") for p in options.get("path", "").split(",") if p]
        self.step = int(options.get("range_bytes", RANGE_BYTES))

    def partitions(self):
        from pyarrow import fs

        out = []
        for path in self.paths:
            system, where = _place(path)
            info = system.get_file_info(where)
            files = [info] if info.is_file else [f for f in system.get_file_info(fs.FileSelector(where)) if f.is_file and f.base_name[0] not in "._"]
            head = path[: len(path) - len(where)] if path.endswith(where) else ""
            out += [_Range(head + f.path, at, min(at + self.step, f.size)) for f in files for at in range(0, f.size, self.step)]
        return out or [_Range("", 0, 0)]

    def read(self, partition) -> Iterator[tuple]:
        if partition.end <= partition.start:
            return
        system, where = _place(partition.value)
        graph, vs, es = None, [], []
        with io.BufferedReader(system.open_input_file(where)) as f:
            at = max(partition.start - 1, 0)
            f.seek(at)
            if partition.start:
                at += len(f.readline())  # the line before the stretch, or the part of a line that starts earlier
            for line in f:
                begins, at = at, at + len(line)
                kind, *rest = line.decode().split() or [""]
                if kind == "t":
                    if graph is not None:
                        yield graph, vs, es
                    graph, vs, es = None, [], []
                    if begins >= partition.end:
                        break
                    graph = int(rest[-1])
                elif kind == "v" and graph is not None:
                    vs.append(int(rest[1]))
                elif kind == "e" and graph is not None:
                    u, v, l = map(int, rest)
                    es.append((min(u, v), max(u, v), l))
                elif graph is None and begins >= partition.end:
                    break
        if graph is not None:
            yield graph, vs, es


@dataclass
class _Written(WriterCommitMessage):
    name: str


class _Writer(DataSourceWriter):
    """Each task writes one file beside the data; only files of tasks that the driver commits become part of it."""

    def __init__(self, options: dict, overwrite: bool):
        self.path, self.overwrite = options["path"].rstrip("/"), overwrite
        self.aside = f"_temporary-{uuid.uuid4().hex}"

    def write(self, rows) -> WriterCommitMessage:
        system, where = _place(self.path)
        name = f"part-{uuid.uuid4().hex}.txt"
        system.create_dir(f"{where}/{self.aside}", recursive=True)
        with system.open_output_stream(f"{where}/{self.aside}/{name}") as f:
            for r in rows:
                f.write((f"t # {r.graph_id}\n" + "".join(f"v {i} {l}\n" for i, l in enumerate(r.v_labels)) + "".join(f"e {e.u} {e.v} {e.l}\n" for e in r.edges)).encode())
        return _Written(name)

    def commit(self, messages) -> None:
        from pyarrow import fs

        system, where = _place(self.path)
        old = [f.path for f in system.get_file_info(fs.FileSelector(where, allow_not_found=True)) if f.is_file] if self.overwrite else []
        for m in messages:
            if m is not None:
                system.move(f"{where}/{self.aside}/{m.name}", f"{where}/{m.name}")
        for path in old:
            system.delete_file(path)
        self._clear()

    def abort(self, messages) -> None:
        self._clear()

    def _clear(self) -> None:
        from pyarrow import fs

        system, where = _place(self.path)
        if system.get_file_info(f"{where}/{self.aside}").type == fs.FileType.Directory:
            system.delete_dir(f"{where}/{self.aside}")


class GraphText(DataSource):
    """`spark.read.format("graph_text")`: transaction text from files or folders, one partition per RANGE_BYTES of a file."""

    @classmethod
    def name(cls) -> str:
        return "graph_text"

    def schema(self) -> str:
        return GRAPH

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(self.options)

    def writer(self, schema: StructType, overwrite: bool) -> DataSourceWriter:
        return _Writer(self.options, overwrite)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(GraphText)
