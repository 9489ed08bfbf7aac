"""Patterns of up to three edges as joins: SQL for Spark and its twin for DuckDB."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.collections import long_sql
from ..sources.workspace import both, run, table

ARM = "'-' || {0}.l || '-' || {0}.lv"


def base(name: str, duck: bool, detail: str = "medium") -> str:
    """WITH list: vs, es, t (edges with end labels) and d (t in both directions)."""
    with_, v, e = long_sql(name, duck, detail)
    return f"""{with_},
      vs AS ({v}), es AS ({e}),
      t AS (SELECT es.graph_id, es.a AS u, es.b AS v, x.label AS lu, es.label AS l, y.label AS lv FROM es
            JOIN vs x ON es.graph_id = x.graph_id AND es.a = x.vkey JOIN vs y ON es.graph_id = y.graph_id AND es.b = y.vkey),
      d AS (SELECT graph_id, u, v, lu, l, lv FROM t UNION ALL SELECT graph_id, v, u, lv, l, lu FROM t)"""


EDGES = "SELECT graph_id, 2 AS n_vertices, 1 AS n_edges, least(lu || '-' || l || '-' || lv, lv || '-' || l || '-' || lu) AS text FROM t"
_X, _Y, _Z = (ARM.format(k) for k in "xyz")
PATHS2 = f"""SELECT x.graph_id, 3 AS n_vertices, 2 AS n_edges, x.lu || '(' || least({_X}, {_Y}) || ',' || greatest({_X}, {_Y}) || ')' AS text
      FROM d x JOIN d y ON x.graph_id = y.graph_id AND x.u = y.u AND x.v < y.v"""
PATHS3 = f"""SELECT x.graph_id, 4 AS n_vertices, 3 AS n_edges,
      least(x.lu || {_X} || {_Y} || {_Z}, z.lv || '-' || z.l || '-' || z.lu || '-' || y.l || '-' || y.lu || '-' || x.l || '-' || x.lu) AS text
      FROM d x JOIN d y ON x.graph_id = y.graph_id AND x.v = y.u AND y.v <> x.u
      JOIN d z ON y.graph_id = z.graph_id AND y.v = z.u AND z.v <> y.u AND z.v <> x.u"""
STARS3 = f"""SELECT x.graph_id, 4 AS n_vertices, 3 AS n_edges,
      x.lu || '(' || least({_X}, {_Y}, {_Z}) || ',' || greatest(least({_X}, {_Y}), least(greatest({_X}, {_Y}), {_Z})) || ',' || greatest({_X}, {_Y}, {_Z}) || ')' AS text
      FROM d x JOIN d y ON x.graph_id = y.graph_id AND x.u = y.u AND x.v < y.v
      JOIN d z ON y.graph_id = z.graph_id AND y.u = z.u AND y.v < z.v"""


def _triangles() -> str:
    corners = {"a": ("x.lu", {"b": "x.l", "c": "z.l"}), "b": ("x.lv", {"a": "x.l", "c": "y.l"}), "c": ("y.lv", {"a": "z.l", "b": "y.l"})}
    walks = []
    for p in ("abc", "acb", "bac", "bca", "cab", "cba"):
        ring, parts = p + p[0], [corners[p[0]][0]]
        for s, e in zip(ring, ring[1:], strict=False):
            parts += ["'-'", corners[s][1][e], "'-'", corners[e][0]]
        walks.append(" || ".join(parts))
    return f"""SELECT x.graph_id, 3 AS n_vertices, 3 AS n_edges, 'o' || least({', '.join(walks)}) AS text
      FROM d x JOIN d y ON x.graph_id = y.graph_id AND x.v = y.u AND x.u < x.v AND y.u < y.v
      JOIN d z ON y.graph_id = z.graph_id AND y.v = z.u AND z.v = x.u"""


TRIANGLES = _triangles()
SHAPES = {"support_edges": EDGES, "paths2": PATHS2, "paths3": PATHS3, "stars3": STARS3, "triangles": TRIANGLES}


def frequent(name: str, shapes: list[str], theta: str, duck: bool, detail: str = "medium", known: dict[str, str] = SHAPES) -> str:
    """Patterns of the given shapes in at least theta of the graphs."""
    union = " UNION ALL ".join(f"SELECT DISTINCT graph_id, n_vertices, n_edges, text FROM ({known[s]}) q_{s}" for s in shapes)
    sql = f"""WITH {base(name, duck, detail)},
      size AS (SELECT count(DISTINCT graph_id) AS n FROM vs), found AS ({union}),
      counts AS (SELECT text, n_vertices, n_edges, count(*) AS frequency FROM found GROUP BY text, n_vertices, n_edges)
      SELECT text, n_vertices, n_edges, CAST(frequency AS BIGINT) AS frequency, round(CAST(frequency AS DOUBLE) / n, 6) AS support
      FROM counts CROSS JOIN size WHERE frequency >= greatest(1, ceil(CAST('{theta}' AS DECIMAL(12,6)) * n))"""
    return both(sql) if duck else sql


CHAINS = {
    "chain1": "SELECT graph_id, 2 AS n_vertices, 1 AS n_edges, lu || '-' || l || '>' || lv AS text FROM t",
    "chain2": "SELECT x.graph_id, 3 AS n_vertices, 2 AS n_edges, x.lu || '-' || x.l || '>' || y.lu || '-' || y.l || '>' || y.lv AS text FROM t x JOIN t y ON x.graph_id = y.graph_id AND x.v = y.u",
    "chain3": "SELECT x.graph_id, 4 AS n_vertices, 3 AS n_edges, x.lu || '-' || x.l || '>' || y.lu || '-' || y.l || '>' || z.lu || '-' || z.l || '>' || z.lv AS text FROM t x JOIN t y ON x.graph_id = y.graph_id AND x.v = y.u JOIN t z ON y.graph_id = z.graph_id AND y.v = z.u",
}


def edge_reports(name: str, theta: str, m: int, duck: bool, shapes: str = EDGES) -> str:
    """WITH list for the filter round on single edges (or other `shapes`), partitions by graph_id modulo m, winners only."""
    return f"""{base(name, duck)},
      ids AS (SELECT DISTINCT graph_id, graph_id % {m} AS pid FROM vs),
      sizes AS (SELECT pid, count(*) AS n_i, greatest(1, ceil(CAST('{theta}' AS DECIMAL(12,6)) * count(*))) AS local_min,
                greatest(0, ceil(CAST('{theta}' AS DECIMAL(12,6)) * count(*)) - 1) AS cap FROM ids GROUP BY pid),
      pat AS (SELECT DISTINCT graph_id, n_edges, text FROM ({shapes}) q),
      local_counts AS (SELECT pat.text, ids.pid, count(*) AS f_i FROM pat JOIN ids ON pat.graph_id = ids.graph_id GROUP BY pat.text, ids.pid),
      reports AS (SELECT text, local_counts.pid AS pid, f_i, cap FROM local_counts JOIN sizes ON local_counts.pid = sizes.pid WHERE f_i >= local_min),
      total AS (SELECT sum(cap) AS c, greatest(1, ceil(CAST('{theta}' AS DECIMAL(12,6)) * sum(n_i))) AS k FROM sizes),
      bounds AS (SELECT text, sum(f_i) AS known_sum, count(*) AS n_reporters, sum(f_i) - sum(cap) AS gain, sum(cap) AS caps FROM reports GROUP BY text)"""


def rounds(theta: str, graphs: str = "count(*)") -> str:
    """WITH list from ids (graph_id, pid; or other rows of which `graphs` counts the graphs) and local_counts (text, pid, f_i) to the bounds of the filter round."""
    return f"""sizes AS (SELECT pid, {graphs} AS n_i, greatest(1, ceil(CAST('{theta}' AS DECIMAL(12,6)) * {graphs})) AS local_min,
                greatest(0, ceil(CAST('{theta}' AS DECIMAL(12,6)) * {graphs}) - 1) AS cap FROM ids GROUP BY pid),
      reports AS (SELECT text, local_counts.pid AS pid, f_i, cap FROM local_counts JOIN sizes ON local_counts.pid = sizes.pid WHERE f_i >= local_min),
      total AS (SELECT sum(cap) AS c, greatest(1, ceil(CAST('{theta}' AS DECIMAL(12,6)) * sum(n_i))) AS k FROM sizes),
      bounds AS (SELECT text, sum(f_i) AS known_sum, count(*) AS n_reporters, sum(f_i) - sum(cap) AS gain, sum(cap) AS caps FROM reports GROUP BY text)"""


FILTERS = {
    "local_support_edges": "SELECT text, CAST(pid AS BIGINT) AS pid, CAST(f_i AS BIGINT) AS f_i FROM local_counts",
    "simple_filter_edges": "SELECT DISTINCT text FROM reports",
    "filter_bound_edges": "SELECT text, CAST(known_sum AS BIGINT) AS known_sum, CAST(n_reporters AS BIGINT) AS n_reporters, CAST(c + gain AS BIGINT) AS upper_bound, caps = c AS settled FROM bounds CROSS JOIN total WHERE c + gain >= k",
    "settled_edges": "SELECT text, CAST(known_sum AS BIGINT) AS frequency FROM bounds CROSS JOIN total WHERE caps = c AND c + gain >= k",
    "work_list_edges": "SELECT b.text, CAST(s.pid AS BIGINT) AS pid FROM bounds b CROSS JOIN total CROSS JOIN sizes s WHERE caps <> c AND c + gain >= k AND NOT EXISTS (SELECT 1 FROM reports r WHERE r.text = b.text AND r.pid = s.pid)",
    "false_positives_edges": "SELECT b.text, CAST(count(*) AS BIGINT) AS frequency FROM bounds b CROSS JOIN total JOIN pat ON pat.text = b.text WHERE c + gain >= k GROUP BY b.text, k HAVING count(*) < k",
}

#: The same as false_positives_edges, from the counts per partition: their sum is the number of graphs.
FALSE_BY_SUMS = "SELECT b.text, CAST(sum(f_i) AS BIGINT) AS frequency FROM local_counts n JOIN bounds b ON n.text = b.text CROSS JOIN total WHERE c + gain >= k GROUP BY b.text, k HAVING sum(f_i) < k"


def whole_word_filters(spark: SparkSession, sf_dir: str, what: str, theta: str, m: int) -> DataFrame:
    """The same over the word_whole collection, whose graphs are single rows: a document's edges are made distinct inside its row.

    Only counts per pattern and partition cross machines; all tables of the filter round are taken from them. Documents whose id is null or repeated make one graph of several rows; such tables go through the joins.
    """
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("graph_id"), F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0)).alias("ws"))
    odd = table(spark, sf_dir, "documents").groupBy("doc_id").count().where("`count` > 1 OR doc_id IS NULL")
    if not odd.isEmpty():
        return run(spark, sf_dir, filters("word_whole", what, theta, m, False))
    here = docs.where(F.size("ws") > 0).withColumn("pid", F.col("graph_id") % m)
    after = F.slice("ws", 2, F.greatest(F.size("ws") - 1, F.lit(0)))
    text = lambda w, x: F.when(w != x, F.concat(F.least(w, x), F.lit("-n-"), F.greatest(w, x)))
    pairs = here.select("pid", F.explode(F.array_distinct(F.zip_with("ws", after, text))).alias("text")).where("text IS NOT NULL")
    used = {"ids": here.select("graph_id", "pid"), "counts": pairs.groupBy("text", "pid").agg(F.count("*").alias("f_i"))}
    body = FILTERS[what] if what != "false_positives_edges" else FALSE_BY_SUMS
    return spark.sql(f"WITH ids AS (SELECT * FROM {{ids}}), local_counts AS (SELECT * FROM {{counts}}), {rounds(theta)} {body}", **used)


def filters(name: str, what: str, theta: str, m: int, duck: bool) -> str:
    sql = f"WITH {edge_reports(name, theta, m, duck)} {FILTERS[what]}"
    return both(sql) if duck else sql
