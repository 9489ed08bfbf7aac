"""Corpus pipeline: quality, near-duplicates, repeated passages, mixing, packing, each over all that is left."""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from motifs.llm import mixing, packing, quality, simhash, substrings
from motifs.llm.common import Scratch
from motifs.llm.queries import tokenizer_path

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
_left: list[Scratch] = []


def _tidy(stage: Stage) -> Stage:
    """A stage that first deletes what the one before kept for its lazy result.

    That result has been written and read again by then. What the files of `docs` still come from stays.
    """
    @wraps(stage)
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        files = docs.inputFiles() if _left else []
        for old in [s for s in _left if not any(s.base.split(":")[-1].lstrip("/") in f for f in files)]:
            old.drop_all()
            _left.remove(old)
        Scratch.made = made = []
        try:
            return stage(spark, docs, sf_dir)
        finally:
            Scratch.made = None
            _left.extend(made)

    return run_stage


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    return quality.resample(docs, labels).where("selected").select("doc.*")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.one_of_each(docs)


def drop_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return substrings.without_repeats(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_documents(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, tokenizer_path())


STAGES: list[tuple[str, Stage]] = [
    ("quality", _tidy(keep_quality)),
    ("near_duplicates", _tidy(drop_near_duplicates)),
    ("repeated_passages", _tidy(drop_repeats)),
    ("mixing", _tidy(mix_sources)),
    ("packing", _tidy(pack_sequences)),
]

#: SQL cannot express the stages; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch, docs = Scratch(spark), spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"pipeline": run}


def oracle_sql() -> dict[str, str]:
    return {} if ORACLE_SQL is None else {"pipeline": ORACLE_SQL}
