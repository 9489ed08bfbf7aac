"""All queries of the pattern miner and what surrounds it, with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .baselines.levelwise import levelwise
from .baselines.serial_split import serial_split
from .baselines.single_node import brute, single_node
from .operators import relational, reports
from .plans import catalogue, miner, workloads
from .sources import collections, workspace
from .streaming import late, streams

SQL_COLLECTIONS = ("order", "session", "word", "tag", "chat")
THETA, PARTS, EDGES = "0.1", 10, 3
#: Edges that a partition should hold at most: PARTS partitions up to ten times as many, then more of them.
ROOM = 400_000
#: Chance of the lattice_caps queries: at 1 no infrequent count is reported and nothing can be capped, at 0.05 little is left open.
CAPS_RHO = "0.4"
mine = partial(miner.mine, room=ROOM)
Query = Callable[[SparkSession, str], DataFrame]


def _shown(result: DataFrame) -> DataFrame:
    return result.select("text", "n_vertices", "n_edges", "frequency", F.round(F.col("support").cast("double"), 6).alias("support"))


def _mined(spark: SparkSession, sf_dir: str, name: str, how: Callable, detail: str = "medium", directed: bool = False) -> DataFrame:
    return _shown(how(collections.collection(spark, sf_dir, name, detail, directed)))


def _miners(edges: int | None) -> dict[str, Callable]:
    return {
        "mine": lambda c: mine(c, THETA, PARTS, max_edges=edges).result,
        "mine_all_reported": lambda c: mine(c, THETA, PARTS, rho="0", max_edges=edges).result,
        "mine_winners_bound": lambda c: mine(c, THETA, PARTS, rho="1", max_edges=edges).result,
        "mine_raw_keys": lambda c: mine(c, THETA, PARTS, packed=False, max_edges=edges).result,
        "simple_filter": lambda c: mine(c, THETA, PARTS, report="winners", use_bound=False, max_edges=edges).result,
        "recount_scan": lambda c: mine(c, THETA, PARTS, rho="1", strategy="scan", max_edges=edges).result,
        "recount_down": lambda c: mine(c, THETA, PARTS, rho="1", strategy="down", max_edges=edges).result,
        "recount_up": lambda c: mine(c, THETA, PARTS, rho="1", strategy="up", max_edges=edges).result,
        "closure_prune": lambda c: mine(c, THETA, PARTS, closure=True, max_edges=edges).result,
        "lattice_caps": lambda c: mine(c, THETA, PARTS, rho=CAPS_RHO, lattice_caps=True, max_edges=edges).result,
        "prefilter_edges": lambda c: mine(c, THETA, PARTS, prefilter_edges=True, max_edges=edges).result,
        "single_node": lambda c: single_node(c, THETA, edges).result,
        "serial_split": lambda c: serial_split(c, THETA, PARTS, edges).result,
        "levelwise": lambda c: levelwise(c, THETA, edges),
    }


#: Up to EDGES edges, as the SQL twins count them, and until no pattern is left.
MINERS, WHOLE = _miners(EDGES), _miners(None)
#: Variants that run on one collection only.
ON_CHAT = {"exhaustive_filter": lambda c: brute(c, THETA, EDGES).result}


#: The directed variant: every recount order, raw keys, closure and caps.
DIRECTED = {
    "mine": {}, "mine_raw_keys": {"packed": False}, "recount_scan": {"rho": "1", "strategy": "scan"}, "recount_down": {"rho": "1", "strategy": "down"},
    "recount_up": {"rho": "1"}, "closure_prune": {"closure": True}, "lattice_caps": {"rho": CAPS_RHO, "lattice_caps": True}, "prefilter_edges": {"prefilter_edges": True},
}


def _directed_miner(options: dict, edges: int | None) -> Callable:
    return lambda c: mine(c, THETA, PARTS, max_edges=edges, directed=True, **options).result


def _sql_query(template: str) -> Query:
    return lambda spark, sf_dir: workspace.run(spark, sf_dir, template)


def _add_whole_words(add: Callable) -> None:
    """The word collection over whole texts and all words; joins on it have no SQL twin, as it would take too long."""
    c = "word_whole"
    spark_long, duck_long = collections.long_sql(c), collections.duck_long(c)
    for k, kind in ((1, "vertex"), (2, "edge")):
        add(f"{kind}_table_{c}", _sql_query(f"WITH {spark_long[0]} {spark_long[k]}"), f"WITH {duck_long[0]} {duck_long[k]}")
    for shape in relational.SHAPES:
        add(f"{shape}_{c}", _sql_query(relational.frequent(c, [shape], "0.05", False)))
    for what in relational.FILTERS:
        add(f"{what}_{c}", partial(relational.whole_word_filters, what=what, theta=THETA, m=PARTS))


#: What a page's tags and a vector's neighbours are in DuckDB.
DOM_ROWS = "SELECT page_id, CAST(generate_subscripts(tags, 1) - 1 AS INT) AS vertex, unnest(tags) AS label FROM (SELECT page_id, regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1) AS tags FROM pages) q"
NEIGHBOURS = """WITH e AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings),
      c AS (SELECT a.vec_id AS u, b.vec_id AS v, round(list_cosine_similarity(a.x, b.x), 6) AS cosine FROM e a JOIN e b ON a.vec_id <> b.vec_id)
      SELECT u, v, r FROM (SELECT u, v, CAST(row_number() OVER (PARTITION BY u ORDER BY cosine DESC, v) AS INT) AS r FROM c) q WHERE r <= 6"""


def _add_reports(add: Callable) -> None:
    """Queries over the reports of the filter round on the order collection, and rows of the nested collections."""
    for what in reports.QUERIES:
        query = partial(reports.by_counts, what=what, theta=THETA) if what in reports.BY_COUNTS else _sql_query(reports.spark_sql("order", what, THETA))
        add(what, query, reports.duck_sql("order", what, THETA))
    add("union_by_name", partial(reports.union_by_name, name="order", theta=THETA), reports.union_by_name_sql("order", THETA))
    add("dom_rows", lambda spark, sf_dir: collections.dom_rows(workspace.table(spark, sf_dir, "pages").select("page_id", "html")).drop("parent"), DOM_ROWS)
    add("neighbours_topk", lambda spark, sf_dir: collections.neighbours_topk(spark, sf_dir).drop("cosine"), NEIGHBOURS)


def _all() -> tuple[dict[str, Query], dict[str, str]]:
    queries: dict[str, Query] = {}
    sql: dict[str, str] = {}

    def add(name: str, query: Query, oracle: str | None = None) -> None:
        queries[name] = query
        if oracle:
            sql[name] = oracle

    upto3 = list(relational.SHAPES)
    for c in SQL_COLLECTIONS:
        theta = {"word": "0.05"}.get(c, THETA)
        spark_long, duck_long = collections.long_sql(c), collections.duck_long(c)
        for k, kind in ((1, "vertex"), (2, "edge")):
            add(f"{kind}_table_{c}", _sql_query(f"WITH {spark_long[0]} {spark_long[k]}"), f"WITH {duck_long[0]} {duck_long[k]}")
            histogram = "SELECT label, CAST(count(*) AS BIGINT) AS freq, CAST(row_number() OVER (ORDER BY count(*) DESC, label) - 1 AS BIGINT) AS code FROM ({}) q GROUP BY label"
            add(f"{kind}_codes_{c}", _sql_query(f"WITH {spark_long[0]} {histogram.format(spark_long[k])}"), f"WITH {duck_long[0]} {histogram.format(duck_long[k])}")
        profile = "SELECT CAST(count(*) AS BIGINT) AS graphs, round(avg(nv), 4) AS avg_v, round(avg(coalesce(ne, 0)), 4) AS avg_e FROM (SELECT graph_id, count(*) AS nv FROM vs GROUP BY graph_id) a LEFT JOIN (SELECT graph_id AS g, count(*) AS ne FROM es GROUP BY graph_id) b ON graph_id = g"
        cyclic = "SELECT graph_id FROM (SELECT graph_id, count(*) AS nv FROM vs GROUP BY graph_id) a JOIN (SELECT graph_id AS g, count(*) AS ne FROM es GROUP BY graph_id) b ON graph_id = g WHERE ne >= nv"
        sized = "SELECT graph_id, CAST(count(*) AS BIGINT) AS ne FROM es GROUP BY graph_id HAVING count(*) BETWEEN 4 AND 9"
        for name, q in (("profile", profile), ("graphs_cyclic", cyclic), ("graphs_by_size", sized)):
            add(f"{name}_{c}", _sql_query(f"WITH {relational.base(c, False)} {q}"), workspace.both(f"WITH {relational.base(c, True)} {q}"))
        for shape in upto3:
            add(f"{shape}_{c}", _sql_query(relational.frequent(c, [shape], theta, False)), relational.frequent(c, [shape], theta, True))
        oracle = relational.frequent(c, upto3, THETA, True)
        for name, how in MINERS.items():
            if name in ("mine", "levelwise", "serial_split", "recount_up") or c == "order":
                add(f"{name}_{c}", partial(_mined, name=c, how=how), oracle)
                add(f"{name}_{c}_whole", partial(_mined, name="word_whole" if c == "word" else c, how=WHOLE[name]))
        for what in relational.FILTERS:
            add(f"{what}_{c}", _sql_query(relational.filters(c, what, THETA, PARTS, False)), relational.filters(c, what, THETA, PARTS, True))
    for c in ("session", "chat"):
        chains = relational.frequent(c, list(relational.CHAINS), THETA, True, known=relational.CHAINS)
        for name, options in DIRECTED.items():
            if name == "mine" or c == "session":
                add(f"{name}_directed_{c}", partial(_mined, name=c, how=_directed_miner(options, EDGES), directed=True), chains)
        add(f"mine_directed_{c}_whole", partial(_mined, name=c, how=_directed_miner({}, None), directed=True))
    for name, options in (("mine_direct_rule", {"report_rule": "direct"}), ("mine_winners_only", {"report": "winners"})):
        add(f"{name}_order", partial(_mined, name="order", how=lambda c, o=options: mine(c, THETA, PARTS, max_edges=EDGES, **o).result), relational.frequent("order", upto3, THETA, True))
    _add_whole_words(add)
    chat = relational.frequent("chat", upto3, THETA, True)
    for name, how in ON_CHAT.items():
        add(f"{name}_chat", partial(_mined, name="chat", how=how), chat)
    for detail in ("coarse", "fine"):
        add(f"mine_order_{detail}", partial(_mined, name="order", how=MINERS["mine"], detail=detail), relational.frequent("order", upto3, THETA, True, detail))
        add(f"mine_order_{detail}_whole", partial(_mined, name="order", how=WHOLE["mine"], detail=detail))
    for c in ("neighbour", "dom"):
        add(f"mine_{c}", partial(_mined, name=c, how=WHOLE["mine"]))
        add(f"levelwise_{c}", partial(_mined, name=c, how=WHOLE["levelwise"]))
        add(f"mine_{c}_upto3", partial(_mined, name=c, how=MINERS["mine"]))
        add(f"levelwise_{c}_upto3", partial(_mined, name=c, how=MINERS["levelwise"]))
    for name, text in catalogue.CATALOGUE.items():
        spark_text, duck_text = text if isinstance(text, tuple) else (text, text)
        add(name, _sql_query(spark_text), workspace.both(duck_text))
    _add_reports(add)
    for part in (workloads, streams, late):
        for name, query in part.queries().items():
            add(name, query, part.oracle_sql().get(name))
    return queries, sql


def queries() -> dict[str, Query]:
    return _all()[0]


def oracle_sql() -> dict[str, str]:
    return _all()[1]
