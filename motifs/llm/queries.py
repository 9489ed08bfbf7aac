"""The registered queries of the training-data operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, hashsearch, langid, mixing, neighbours, packing, quality, simhash, substrings, toxicity


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _part(doc_id: str, n: int):
    return F.crc32(F.col(doc_id).cast("string")) % n


def op1_language_families(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = langid.fit(docs.where(_part("doc_id", 4) != 2))
    return langid.identify(docs, model).select("doc_id", (_part("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score")


def op2_pareto_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mixing.mix(docs, carry=[]).select("doc_id", "size", "source_size", "target", "taken", "copies", "inclusion")


def tokenizer_path() -> str:
    from motifs import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op3_cutting_stock(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents").select("doc_id", "text"), tokenizer_path())


def op4_nn_descent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbours.link_vectors(_table(spark, sf_dir, "embeddings").select("vec_id", "embedding"))


def op6_multi_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = _table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return hashsearch.search(vectors, vectors.where("vec_id % 100 = 0"))


def op5_prefix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.sql("SELECT -1L AS conv_id, id AS turn, IF(id = 0, 'user', 'assistant') AS role, '</s>[INST] ok [/INST]' AS text FROM range(2)")
    return chat.read_back(chat.format_chats(turns.unionByName(extra)))


def op7_importance_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality.resample(docs, _table(spark, sf_dir, "labels").select("doc_id", "quality"), carry=[])


def op8_gray_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return simhash.near_duplicates(docs, carry=[]).drop("row", "group")


def op9_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return substrings.remove_repeats(docs, carry=[]).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op10_pu_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    labels = _table(spark, sf_dir, "labels").select("doc_id", "toxic")
    model = toxicity.fit(docs.where(_part("doc_id", 3) != 1), labels.where(_part("doc_id", 3) != 1))
    return toxicity.score(docs, model).select(
        "doc_id", (_part("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted")
    )


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_language_families, op2_pareto_mix, op3_cutting_stock, op4_nn_descent, op5_prefix_targets, op6_multi_index, op7_importance_resampling, op8_gray_simhash, op9_repeated_passages, op10_pu_toxicity)}


_CHAT_SQL = r"""WITH t AS (
      SELECT conv_id, turn, coalesce(role, '') AS r, coalesce(text, '') AS x FROM conversations
      UNION ALL SELECT -1, i, CASE WHEN i = 0 THEN 'user' ELSE 'assistant' END, '</s>[INST] ok [/INST]' FROM range(2) q(i)),
    size AS (SELECT *, length(x) + length(regexp_replace(x, '[^\[\]<\\]', '', 'g')) AS body, length(r) + length(regexp_replace(r, '[^\[\]<\\]', '', 'g')) AS tag FROM t),
    ends AS (SELECT *, sum(CASE r WHEN 'user' THEN 14 WHEN 'assistant' THEN 12 ELSE 15 + tag END + body) OVER w AS upto,
      row_number() OVER w AS n, count(*) OVER (PARTITION BY conv_id) AS of_n FROM size
      WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, r, x ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)),
    said AS (SELECT conv_id, count(*) AS n_turns, string_agg(r || chr(10) || x || chr(10), '' ORDER BY n) AS all_text,
      coalesce(string_agg(x, '' ORDER BY n) FILTER (WHERE r = 'assistant'), '') AS loss,
      sum(CASE WHEN r = 'assistant' OR n = of_n THEN upto ELSE 0 END) AS formatted_chars FROM ends GROUP BY conv_id)
    SELECT CAST(conv_id AS BIGINT) AS conv_id, CAST(n_turns AS BIGINT) AS n_turns, sha256(all_text) AS turns_sha256, CAST(length(loss) AS BIGINT) AS loss_chars,
      sha256(loss) AS loss_sha256, CAST(formatted_chars AS BIGINT) AS formatted_chars FROM said"""

_REPEATS_SQL = r"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS ws FROM documents),
    w AS (SELECT rid, generate_subscripts(ws, 1) AS pos, unnest(ws) AS word FROM d),
    runs AS (SELECT rid, pos, CASE WHEN pos + 34 <= len(ws) THEN array_to_string(list_slice(ws, pos, pos + 34), ' ') END AS run FROM w JOIN d USING (rid)),
    often AS (SELECT rid, pos, CASE WHEN run IS NULL THEN 0 WHEN count(*) OVER (PARTITION BY run) > 1 THEN 1 ELSE 0 END AS again FROM runs),
    gone AS (SELECT rid, pos, max(again) OVER (PARTITION BY rid ORDER BY pos ROWS BETWEEN 34 PRECEDING AND CURRENT ROW) AS off FROM often),
    kept AS (SELECT rid, count(*) AS n, sum(off) AS off, string_agg(word, ' ' ORDER BY pos) FILTER (WHERE off = 0) AS rest FROM w JOIN gone USING (rid, pos) GROUP BY rid)
    SELECT doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_words, CAST(coalesce(off, 0) AS BIGINT) AS n_removed, sha256(coalesce(rest, '')) AS kept_sha256 FROM d LEFT JOIN kept USING (rid)"""


def oracle_sql() -> dict[str, str]:
    """The queries that SQL can express; the others are held against brute force or held-out rows in the tests."""
    return {"op5_prefix_targets": _CHAT_SQL, "op9_repeated_passages": _REPEATS_SQL}
