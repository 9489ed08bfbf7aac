"""Edges and paths of two edges of the order collection, counted per partition: each order's patterns are made in its own row."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.workspace import Workspace, table

#: Keys that have to name one row each, and columns that have to be filled, for a row of lines to be the whole graph.
KEYS = {"orders": "o_orderkey", "customer": "c_custkey", "part": "p_partkey", "supplier": "s_suppkey", "nation": "n_nationkey", "region": "r_regionkey"}
FILLED = {"lineitem": ("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag"), "region": ("r_name",)}

_PLACES = "(SELECT n_nationkey, 'R:' || r_name AS r FROM {nation} JOIN {region} ON n_regionkey = r_regionkey)"
_LINES = f"""SELECT l_orderkey AS g, kind, flag, r
      FROM (SELECT l_partkey, l_orderkey, min(l_returnflag) AS flag, min(l_suppkey) AS sk FROM {{lineitem}} GROUP BY l_partkey, l_orderkey) i
      LEFT JOIN (SELECT p_partkey, CASE WHEN p_size <= 25 THEN 'Ps' ELSE 'Pl' END AS kind FROM {{part}}) p ON l_partkey = p_partkey
      LEFT JOIN (SELECT s_suppkey, r FROM {{supplier}} JOIN {_PLACES} n ON s_nationkey = n_nationkey) s ON sk = s_suppkey"""
_HEADS = f"SELECT o_orderkey AS g, 'C' AS c, r AS cr FROM {{orders}} JOIN {{customer}} ON o_custkey = c_custkey JOIN {_PLACES} n ON c_nationkey = n_nationkey"
_GRAPHS = """SELECT l.g, ls, c, cr FROM (SELECT g, collect_list(CASE WHEN kind IS NOT NULL AND r IS NOT NULL THEN struct(kind, flag, r) END) AS ls FROM {lines} GROUP BY g) l
      LEFT JOIN {heads} h ON l.g = h.g WHERE size(ls) > 0 OR c IS NOT NULL"""


def _edge(a: str, l: str, b: str) -> str:
    return f"least({a} || '-{l}-' || {b}, {b} || '-{l}-' || {a})"


def _path(centre: str, one: str, other: str) -> str:
    return f"concat({centre}, '(', least({one}, {other}), ',', greatest({one}, {other}), ')')"


def _paths(centre: str, arms: str) -> str:
    """All pairs of the arms at a centre."""
    return f"flatten(transform({arms}, (a, i) -> transform(slice({arms}, i + 2, size({arms})), b -> {_path(centre, 'a', 'b')})))"


_TIE = "'-f:' || x.flag || '-'"
_AT_ORDER = f"concat(transform(ls, x -> {_TIE} || x.kind), array('-o-' || c))"
_AT_REGION = "concat(transform(filter(ls, x -> x.r = q), x -> '-s-' || x.kind), CASE WHEN c IS NOT NULL AND cr = q THEN array('-l-' || c) ELSE CAST(array() AS ARRAY<STRING>) END)"
_HEADLESS = f"""transform(ls, x -> {_edge('x.kind', 's', 'x.r')}),
      flatten(transform(array_distinct(transform(ls, x -> x.r)), q -> {_paths('q', _AT_REGION)}))"""
_WITH_HEAD = f"""transform(ls, x -> least('O' || {_TIE} || x.kind, x.kind || {_TIE} || 'O')), {_paths("'O'", _AT_ORDER)},
      transform(ls, x -> {_path('x.kind', _TIE + " || 'O'", "'-s-' || x.r")}),
      array({_edge("'O'", 'o', 'c')}, {_edge('c', 'l', 'cr')}, {_path('c', "'-o-O'", "'-l-' || cr")})"""
_PATTERNS = f"array_distinct(CASE WHEN c IS NULL THEN concat({_HEADLESS}) ELSE concat({_HEADLESS}, {_WITH_HEAD}) END)"


def _odd(spark: SparkSession, sf_dir: str) -> bool:
    """Whether a key names several rows or a column has nulls."""
    empty = lambda columns: reduce(lambda a, b: a | b, (F.col(c).isNull() for c in columns))
    if any(not table(spark, sf_dir, t).where(empty(columns)).isEmpty() for t, columns in FILLED.items()):
        return True
    return any(not table(spark, sf_dir, t).groupBy(key).count().where(f"`count` > 1 AND {key} IS NOT NULL").isEmpty() for t, key in KEYS.items())


def local_counts(spark: SparkSession, sf_dir: str, m: int) -> DataFrame | None:
    """(pid, text, f_i): graphs with a pattern per partition (id modulo m), and under a null text all of its graphs; None for tables with odd keys.

    Lines move once by part and once by order; nothing else that grows with them is moved or written.
    """
    if _odd(spark, sf_dir):
        return None
    used = {t: table(spark, sf_dir, t) for t in ("lineitem", *KEYS)}
    used["lineitem"] = used["lineitem"].select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag").repartition("l_partkey")
    run = lambda text: spark.sql(text, **{t: df for t, df in used.items() if "{" + t + "}" in text})
    graphs = spark.sql(_GRAPHS, lines=run(_LINES).repartition("g"), heads=run(_HEADS))
    rows = graphs.selectExpr(f"g % {m} AS pid", f"explode(concat(array(CAST(NULL AS STRING)), {_PATTERNS})) AS text")
    return Workspace(spark).keep(rows.groupBy("pid", "text").agg(F.count("*").alias("f_i")))
