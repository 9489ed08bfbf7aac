"""Queries over what the filter round reports, as SQL for Spark with a twin for DuckDB.

Patterns are those of one and two edges; partitions are graph ids modulo m, so that both engines deal alike.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..sources import workspace
from .ordercounts import local_counts
from .relational import EDGES, PATHS2, edge_reports, rounds

FOUND = f"{EDGES} UNION ALL {PATHS2}"
PARTS = 10
#: Relative error asked of the approximate count, and the one that the check allows.
RSD, ALLOWED = 0.02, 0.15

_JOINED = "SELECT {hint} r.text AS text, CAST(r.pid AS BIGINT) AS pid, CAST(r.f_i AS BIGINT) AS f_i, CAST(z.local_min AS BIGINT) AS local_min FROM reports r JOIN sizes z ON r.pid = z.pid"
_LOOSE = "(SELECT c + gain - f AS loose FROM bounds JOIN (SELECT text, count(*) AS f FROM pat GROUP BY text) n ON bounds.text = n.text CROSS JOIN total WHERE c + gain >= k) q"
_PIDS = range(PARTS)

#: One text for both engines, or a pair (Spark, DuckDB).
QUERIES: dict[str, str | tuple[str, str]] = {
    "shuffle_hash_reports": _JOINED.format(hint="/*+ SHUFFLE_HASH(z) */"),
    "merge_join_reports": _JOINED.format(hint="/*+ MERGE(z) */"),
    "order_candidates": "SELECT p.n_edges AS n_edges, b.text AS text, CAST(c + gain AS BIGINT) AS upper_bound FROM bounds b JOIN (SELECT DISTINCT text, n_edges FROM pat) p ON b.text = p.text CROSS JOIN total WHERE c + gain >= k ORDER BY p.n_edges, b.text",
    "topk_patterns": "SELECT text, CAST(count(*) AS BIGINT) AS frequency FROM pat GROUP BY text ORDER BY frequency DESC, text LIMIT 10",
    "winners_union": "SELECT text FROM reports WHERE pid % 2 = 0 UNION SELECT text FROM reports WHERE pid % 2 = 1",
    "common_patterns": "SELECT text FROM reports WHERE pid = 0 INTERSECT SELECT text FROM reports WHERE pid = 1",
    "bound_quantiles": (
        f"SELECT round(percentile(CAST(loose AS DOUBLE), 0.5), 6) AS med, round(percentile(CAST(loose AS DOUBLE), 0.9), 6) AS p90 FROM {_LOOSE}",
        f"SELECT round(quantile_cont(CAST(loose AS DOUBLE), 0.5), 6) AS med, round(quantile_cont(CAST(loose AS DOUBLE), 0.9), 6) AS p90 FROM {_LOOSE}",
    ),
    "reporters_bitmap": "SELECT text, CAST(bit_or(CAST(1 << CAST(pid AS INT) AS BIGINT)) AS BIGINT) AS pids, CAST(count(*) AS BIGINT) AS n_reporters FROM reports GROUP BY text",
    "pivot_support": (
        f"SELECT * FROM (SELECT text, pid, CAST(f_i AS BIGINT) AS f_i FROM local_counts) PIVOT (sum(f_i) FOR pid IN ({', '.join(f'{i} AS p{i}' for i in _PIDS)}))",
        f"SELECT text, {', '.join(f'CAST(sum(CASE WHEN pid = {i} THEN f_i END) AS BIGINT) AS p{i}' for i in _PIDS)} FROM local_counts GROUP BY text",
    ),
    "approx_support": (
        f"SELECT text, CAST(count(*) AS BIGINT) AS frequency, abs(approx_count_distinct(graph_id, {RSD}) - count(*)) <= {ALLOWED} * count(*) AS close FROM pat GROUP BY text",
        "SELECT text, CAST(count(*) AS BIGINT) AS frequency, true AS close FROM pat GROUP BY text",
    ),
    "support_bitmap": (
        "SELECT text, CAST(sum(bitmap_count(bits)) AS BIGINT) AS frequency FROM (SELECT text, bitmap_construct_agg(bitmap_bit_position(graph_id)) AS bits FROM found GROUP BY text, bitmap_bucket_number(graph_id)) q GROUP BY text",
        "SELECT text, CAST(count(DISTINCT graph_id) AS BIGINT) AS frequency FROM found GROUP BY text",
    ),
    "graphs_with_label": (
        "SELECT graph_id FROM (SELECT graph_id, collect_set(label) AS labels FROM vs GROUP BY graph_id) q WHERE array_contains(labels, 'R:ASIA') AND NOT exists(labels, x -> x LIKE 'R:E%')",
        "SELECT graph_id FROM (SELECT graph_id, list(DISTINCT label) AS labels FROM vs GROUP BY graph_id) q WHERE list_contains(labels, 'R:ASIA') AND len(list_filter(labels, lambda x: x LIKE 'R:E%')) = 0",
    ),
}
_EVEN = "SELECT text, CAST(pid AS BIGINT) AS pid, CAST(f_i AS BIGINT) AS f_i FROM reports WHERE pid % 2 = 0"
_ODD = "SELECT CAST(f_i AS BIGINT) AS f_i, text FROM reports WHERE pid % 2 = 1"


def _with(name: str, theta: str, duck: bool) -> str:
    return f"WITH {edge_reports(name, theta, PARTS, duck, FOUND)}, found AS ({FOUND})"


def spark_sql(name: str, what: str, theta: str) -> str:
    text = QUERIES[what]
    return f"{_with(name, theta, False)} {text if isinstance(text, str) else text[0]}"


#: Queries that are made from counts per pattern and partition, without the joins; and the frame of the one that sums the counts again.
BY_COUNTS = ("merge_join_reports", "bound_quantiles")
LOOSE_BY_SUMS = _LOOSE.replace("(SELECT text, count(*) AS f FROM pat GROUP BY text)", "(SELECT text, sum(f_i) AS f FROM local_counts GROUP BY text)")

def duck_sql(name: str, what: str, theta: str) -> str:
    text = QUERIES[what]
    return workspace.both(f"{_with(name, theta, True)} {text if isinstance(text, str) else text[1]}")


def by_counts(spark: SparkSession, sf_dir: str, what: str, theta: str) -> DataFrame:
    """A query of BY_COUNTS on the order collection, from counts made order by order; tables with odd keys go through the joins."""
    counts = local_counts(spark, sf_dir, PARTS)
    if counts is None:
        return workspace.run(spark, sf_dir, spark_sql("order", what, theta))
    text = QUERIES[what]
    body = (text if isinstance(text, str) else text[0]).replace(_LOOSE, LOOSE_BY_SUMS)
    ids = "SELECT pid, f_i AS n FROM {counts} WHERE text IS NULL"
    found = "SELECT text, pid, f_i FROM {counts} WHERE text IS NOT NULL"
    return spark.sql(f"WITH ids AS ({ids}), local_counts AS ({found}), {rounds(theta, 'sum(n)')} {body}", counts=counts)


def union_by_name(spark: SparkSession, sf_dir: str, name: str, theta: str) -> DataFrame:
    """Reports of even and odd partitions with their columns in another order; the odd ones do not say their partition."""
    even, odd = (workspace.run(spark, sf_dir, f"{_with(name, theta, False)} {q}") for q in (_EVEN, _ODD))
    return even.unionByName(odd, allowMissingColumns=True)


def union_by_name_sql(name: str, theta: str) -> str:
    return workspace.both(f"{_with(name, theta, True)} SELECT text, pid, f_i FROM ({_EVEN} UNION ALL BY NAME {_ODD}) q")
