"""Graph collections derived from the given tables, in long form (SQL) and nested form."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from html.parser import HTMLParser

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .workspace import Workspace, both, run, table

#: Labels with a name of their own: the most frequent ones. The others have a code but no name; a pattern of one stops with an error.
ALPHABET = 100_000
#: Codes of labels without a name: so many that way, edge label and vertex label of an edge still fit 64 bits together.
NAMELESS = 1 << 29
NAMES = ("order", "session", "word", "tag", "chat", "neighbour", "dom")


def _order(detail: str) -> tuple[str, str, str]:
    part = {"coarse": "'P'", "medium": "CASE WHEN p_size <= 25 THEN 'Ps' ELSE 'Pl' END", "fine": "p_type"}[detail]
    region = "'R'" if detail == "coarse" else "'R:' || r_name"
    flag = "CASE WHEN min(l_returnflag) = 'R' THEN 'back' ELSE 'kept' END" if detail == "coarse" else "min(l_returnflag)"
    order, customer = ("'O:' || o_orderpriority", "'C:' || c_mktsegment") if detail == "fine" else ("'O'", "'C'")
    with_ = f"""
      items AS (SELECT l_orderkey AS g, l_partkey AS pk, {flag} AS flag, min(l_suppkey) AS sk FROM {{lineitem}} GROUP BY l_orderkey, l_partkey),
      places AS (SELECT n_nationkey, {region} AS r FROM {{nation}} JOIN {{region}} ON n_regionkey = r_regionkey),
      heads AS (SELECT o_orderkey AS g, {order} AS o, {customer} AS c, r FROM {{orders}} JOIN {{customer}} ON o_custkey = c_custkey
                JOIN places ON c_nationkey = n_nationkey WHERE o_orderkey IN (SELECT l_orderkey FROM {{lineitem}})),
      lines AS (SELECT g, 'p' || CAST(pk AS VARCHAR(20)) AS p, {part} AS kind, flag, r FROM items JOIN {{part}} ON pk = p_partkey
                JOIN {{supplier}} ON sk = s_suppkey JOIN places ON s_nationkey = n_nationkey)"""
    vertices = """
      SELECT g AS graph_id, 'o' AS vkey, o AS label FROM heads UNION ALL SELECT g, 'c', c FROM heads
      UNION ALL SELECT g, p, kind FROM lines
      UNION ALL SELECT g, r, r FROM (SELECT g, r FROM heads UNION SELECT g, r FROM lines) regions"""
    edges = """
      SELECT g AS graph_id, 'o' AS a, p AS b, 'f:' || flag AS label FROM lines UNION ALL SELECT g, p, r, 's' FROM lines
      UNION ALL SELECT g, 'o', 'c', 'o' FROM heads UNION ALL SELECT g, 'c', r, 'l' FROM heads"""
    return with_, vertices, edges


def _sequence(body: str, gap: str) -> tuple[str, str, str]:
    return (
        f"\n      steps AS ({body})",
        "SELECT g AS graph_id, CAST(pos AS VARCHAR(20)) AS vkey, label FROM steps",
        f"SELECT a.g AS graph_id, CAST(a.pos AS VARCHAR(20)) AS a, CAST(b.pos AS VARCHAR(20)) AS b, {gap} AS label FROM steps a JOIN steps b ON a.g = b.g AND b.pos = a.pos + 1",
    )


def _tokens(table_: str, key: str, text: str, pattern: str, group: int, most: int | None, duck: bool) -> str:
    if duck:
        got = f"regexp_extract_all({text}, '{pattern}', {group})"
        got = f"list_slice({got}, 1, {most})" if most else got
        return f"SELECT g, generate_subscripts(ws, 1) AS pos, unnest(ws) AS w FROM (SELECT {key} AS g, {got} AS ws FROM {{{table_}}})"
    got = f"regexp_extract_all({text}, r'{pattern}', {group})"
    got = f"slice({got}, 1, {most})" if most else got
    return f"SELECT g, pos, w FROM (SELECT {key} AS g, {got} AS ws FROM {{{table_}}}) LATERAL VIEW posexplode(ws) t AS pos, w"


def _adjacent(tokens: str, common: int | None) -> tuple[str, str, str]:
    pick = f"(SELECT w FROM (SELECT w, count(*) AS n FROM tokens GROUP BY w ORDER BY n DESC, w LIMIT {common}) c)" if common else "(SELECT DISTINCT w FROM tokens)"
    with_ = f"""
      tokens AS ({tokens}), known AS {pick},
      seen AS (SELECT g, pos, w FROM tokens WHERE w IN (SELECT w FROM known))"""
    vertices = "SELECT DISTINCT g AS graph_id, w AS vkey, w AS label FROM seen"
    edges = "SELECT DISTINCT x.g AS graph_id, least(x.w, y.w) AS a, greatest(x.w, y.w) AS b, 'n' AS label FROM seen x JOIN seen y ON x.g = y.g AND y.pos = x.pos + 1 WHERE x.w <> y.w"
    return with_, vertices, edges


def long_sql(name: str, duck: bool = False, detail: str = "medium") -> tuple[str, str, str]:
    """(WITH list, vertices, edges) of a collection; {table} marks stay."""
    if name == "order":
        return _order(detail)
    if name == "session":
        # Spark's seconds drop fractions and follow the session's time zone; differences of timestamps do neither. DuckDB's nulls come last.
        time, gap = ("epoch(ts)", "43200") if duck else ("ts", "INTERVAL '12' HOUR")
        order = "ts, event_id" if duck else "ts NULLS LAST, event_id NULLS LAST"
        kind = "CASE WHEN event_type IN ('view', 'click') THEN 'browse' WHEN event_type = 'error' THEN 'error' ELSE 'convert' END"
        body = f"SELECT user_id * 100 + weekofyear(ts) AS g, row_number() OVER (PARTITION BY user_id, weekofyear(ts) ORDER BY {order}) AS pos, {kind} AS label, {time} AS t FROM {{events}}"
        return _sequence(body, f"CASE WHEN b.t - a.t < {gap} THEN 'q' ELSE 'm' END")
    if name == "chat":
        body = "SELECT conv_id AS g, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS pos, role || CASE WHEN length(text) < 300 THEN '-s' ELSE '-l' END AS label FROM {conversations}"
        return _sequence(body, "'r'")
    if name == "word":
        return _adjacent(_tokens("documents", "doc_id", "lower(text)", r"\p{L}+", 0, 120, duck), 200)
    if name == "word_whole":
        return _adjacent(_tokens("documents", "doc_id", "lower(text)", r"\p{L}+", 0, None, duck), None)
    if name == "tag":
        return _adjacent(_tokens("pages", "page_id", "lower(html)", "<([a-z][a-z0-9]*)", 1, None, duck), None)
    raise KeyError(name)


def nested_vertices(rows: DataFrame) -> DataFrame:
    return rows.select("graph_id", F.explode("vs").alias("v")).select("graph_id", "v.vkey", "v.label")


def nested_edges(rows: DataFrame) -> DataFrame:
    return rows.select("graph_id", F.explode("es").alias("e")).select("graph_id", "e.a", "e.b", "e.label")


def vertices_of(spark: SparkSession, sf_dir: str, name: str, detail: str = "medium") -> DataFrame:
    if name in NESTED:
        return nested_vertices(NESTED[name](spark, sf_dir))
    with_, v, _ = long_sql(name, detail=detail)
    return run(spark, sf_dir, f"WITH {with_} {v}")


def edges_of(spark: SparkSession, sf_dir: str, name: str, detail: str = "medium") -> DataFrame:
    if name in NESTED:
        return nested_edges(NESTED[name](spark, sf_dir))
    with_, _, e = long_sql(name, detail=detail)
    return run(spark, sf_dir, f"WITH {with_} {e}")


class _Tags(HTMLParser):
    VOID = frozenset({"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"})

    def __init__(self):
        super().__init__()
        self.open, self.vs, self.es = [], [], []

    def handle_starttag(self, tag, attrs):
        i = len(self.vs)
        self.vs.append({"vkey": str(i), "label": tag})
        if self.open:
            self.es.append({"a": str(self.open[-1][0]), "b": str(i), "label": "c"})
        if tag not in self.VOID:
            self.open.append((i, tag))

    def handle_endtag(self, tag):
        at = next((k for k in range(len(self.open) - 1, -1, -1) if self.open[k][1] == tag), None)
        if at is not None:
            del self.open[at:]


_NESTED = "graph_id long, vs array<struct<vkey:string,label:string>>, es array<struct<a:string,b:string,label:string>>"


def _dom(spark: SparkSession, sf_dir: str) -> DataFrame:
    def parse(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = []
            for page, html in zip(b["page_id"], b["html"], strict=True):
                p = _Tags()
                p.feed(html or "")
                rows.append((page, p.vs, p.es))
            yield pd.DataFrame(rows, columns=["graph_id", "vs", "es"])

    return table(spark, sf_dir, "pages").select("page_id", "html").mapInPandas(parse, _NESTED)


@F.udtf(returnType="vertex int, label string, parent int")
class DomRows:
    """Table function (html): one row per element in document order, with the element it stands in (null: none)."""

    def eval(self, html: str):
        p = _Tags()
        p.feed(html or "")
        above = {int(e["b"]): int(e["a"]) for e in p.es}
        for i, v in enumerate(p.vs):
            yield i, v["label"], above.get(i)


def dom_rows(pages: DataFrame) -> DataFrame:
    """(page_id, vertex, label, parent) of pages (page_id, html)."""
    spark = pages.sparkSession
    spark.udtf.register("dom_rows", DomRows)
    return spark.sql("SELECT page_id, d.vertex, d.label, d.parent FROM {pages}, LATERAL dom_rows(html) d", pages=pages)


def _unit(column) -> np.ndarray:
    m = np.array([np.asarray(v, float) for v in column])
    return m / np.sqrt((m * m).sum(1, keepdims=True))


def neighbours_topk(spark: SparkSession, sf_dir: str, k: int = 6, block: int = 4096, spread: int = 12) -> DataFrame:
    """(u, v, r, cosine): the k nearest of each vector by cosine. Blocks of rows meet pairwise; k rows per vector and block leave a task.

    A row is sent once per block, so blocks are large; small tables are dealt to up to `spread` blocks, to keep all cores busy.
    """
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    n = rows.count()
    blocks = max(n // block + 1, min(n // 512 + 1, spread))
    dealt = rows.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
    left = dealt.withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).select(F.col("b").alias("x"), F.col("o").alias("y"), "vec_id", "embedding")
    right = dealt.withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).select(F.col("o").alias("x"), F.col("b").alias("y"), "vec_id", "embedding")

    def nearest(key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame({"u": [], "v": [], "cosine": []})
        b = b.sort_values("vec_id", kind="stable")
        ia, ib = a["vec_id"].to_numpy(), b["vec_id"].to_numpy()
        xa, xb, most, out = _unit(a["embedding"]), _unit(b["embedding"]).T, min(k, len(ib)), []
        for at in range(0, len(ia), 256):
            ids = ia[at : at + 256]
            # Millionths of cosine, then the smaller id: one whole number that no other row of the block has.
            rank = np.rint((xa[at : at + 256] @ xb) * 1e6) * len(ib) - np.arange(len(ib))
            rank[np.isnan(rank)] = -np.inf
            lo, hi = np.searchsorted(ib, ids), np.searchsorted(ib, ids, "right")
            for i in np.flatnonzero(hi > lo):
                rank[i, lo[i] : hi[i]] = -np.inf
            top = np.argpartition(rank, len(ib) - most, 1)[:, len(ib) - most :]
            got = np.take_along_axis(rank, top, 1)
            part = pd.DataFrame({"u": np.repeat(ids, most), "v": ib[top.ravel()], "cosine": np.ceil(got.ravel() / len(ib)) / 1e6})
            out.append(part[np.isfinite(got.ravel())])
        return pd.concat(out)

    pairs = left.groupBy("x", "y").cogroup(right.groupBy("x", "y")).applyInPandas(nearest, "u long, v long, cosine double")
    place = F.row_number().over(Window.partitionBy("u").orderBy(F.desc("cosine"), "v"))
    return pairs.withColumn("r", place).where(F.col("r") <= k).select("u", "v", "r", "cosine")


def _near(spark: SparkSession, sf_dir: str, k: int = 6, block: int = 4096, group: int = 4096) -> DataFrame:
    """Each vector with its k nearest and the ties among them; about `group` vectors are built by one call."""
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label")
    full = neighbours_topk(spark, sf_dir, k, block).join(rows.select(F.col("vec_id").alias("v"), "embedding", "label"), "v")
    groups = max(rows.count() // group + 1, 12)

    def build(b: pd.DataFrame) -> pd.DataFrame:
        b = b.sort_values(["u", "v"])
        us, all_vs, labels, cosines, x = b["u"].to_numpy(), b["v"].tolist(), b["label"].tolist(), b["cosine"].tolist(), _unit(b["embedding"])
        cuts = np.flatnonzero(np.append(True, us[1:] != us[:-1])).tolist()
        found = []
        for lo, hi in zip(cuts, [*cuts[1:], len(us)], strict=True):
            cos, vs = np.round(x[lo:hi] @ x[lo:hi].T, 6).tolist(), all_vs[lo:hi]
            nodes = [{"vkey": "*", "label": "*"}, *({"vkey": str(v), "label": f"L{l % 3}"} for v, l in zip(vs, labels[lo:hi], strict=True))]
            ties = [{"a": "*", "b": str(v), "label": "h" if c >= 0.35 else "m" if c >= 0.3 else "w"} for v, c in zip(vs, cosines[lo:hi], strict=True)]
            ties += [{"a": str(vs[i]), "b": str(vs[j]), "label": "k"} for i in range(len(vs)) for j in range(i) if cos[i][j] >= 0.2]
            found.append((int(us[lo]), nodes, ties))
        return pd.DataFrame(found, columns=["graph_id", "vs", "es"])

    return full.groupBy(F.pmod(F.xxhash64("u"), F.lit(groups))).applyInPandas(build, _NESTED)


#: Collections that are built nested, by Python, from a given table.
NESTED = {"dom": _dom, "neighbour": _near}


def rank_codes(labels: DataFrame) -> DataFrame:
    """(label, code, freq) of the ALPHABET most frequent labels: codes from 0, the more frequent label first. They are few, so one task may number them."""
    counts = labels.groupBy("label").agg(F.count("*").alias("freq")).orderBy(F.desc("freq"), "label").limit(ALPHABET)
    return counts.withColumn("code", F.row_number().over(Window.orderBy(F.desc("freq"), "label")) - 1).select("label", "code", "freq")


def nest(vertices: DataFrame, edges: DataFrame, directed: bool = False) -> DataFrame:
    """GRAPH rows from coded long forms (graph_id, vkey, code) and (graph_id, a, b, code): one edge per pair (directed: per way; the smallest code), no loops."""
    vs = vertices.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("vkey", "code"))).alias("vs"))
    low, high = (F.col("a"), F.col("b")) if directed else (F.least("a", "b"), F.greatest("a", "b"))
    pair = edges.where("a <> b").groupBy("graph_id", low.alias("a"), high.alias("b")).agg(F.min("code").alias("code"))
    es = pair.groupBy("graph_id").agg(F.collect_list(F.struct("a", "b", "code")).alias("es"))
    keys = F.transform("vs", lambda x: x.vkey)
    at = lambda x: (F.array_position("keys", x) - 1).cast("int")
    ends = F.transform(F.coalesce("es", F.array()), lambda e: F.struct((at(e.a) if directed else F.least(at(e.a), at(e.b))).alias("u"), (at(e.b) if directed else F.greatest(at(e.a), at(e.b))).alias("v"), e.code.cast("int").alias("l")))
    out = vs.join(es, "graph_id", "left").withColumn("keys", keys)
    return out.select("graph_id", F.transform("vs", lambda x: x.code.cast("int")).alias("v_labels"), F.array_sort(ends).alias("edges"))


class Names(list):
    """Names by code. A label that is too rare to have one may share its code with others, so it is never shown."""

    def __getitem__(self, code):
        if code >= len(self):
            raise OverflowError(f"a pattern has a label beyond the {len(self)} most frequent ones")
        return super().__getitem__(code)


def _beyond(label):
    """Code of a label that has no rank."""
    return F.pmod(F.xxhash64(label), F.lit(NAMELESS)) + F.lit(ALPHABET)


def code_labels(rows: DataFrame, codes: DataFrame) -> DataFrame:
    """Rows with the code of their label instead of it: its rank, or one beyond ALPHABET by a hash."""
    coded = rows.join(F.broadcast(codes.select("label", "code")), "label", "left")
    return coded.where("label IS NOT NULL").withColumn("code", F.coalesce(F.col("code"), _beyond(F.col("label"))).cast("int")).drop("label")


@dataclass
class Collection:
    """Nested graphs with the names of vertex and edge label codes."""

    graphs: DataFrame
    vertex_names: list[str]
    edge_names: list[str]


def from_long(vertices: DataFrame, edges: DataFrame, keep: bool = True, directed: bool = False) -> Collection:
    """Code the labels of long forms and nest them; written once, as every round of a miner reads the graphs."""
    spark = vertices.sparkSession
    space = Workspace(spark)
    vertices, edges = (space.keep(vertices), space.keep(edges)) if keep else (vertices, edges)
    codes = [space.keep(rank_codes(df)) for df in (vertices, edges)]
    names = [Names(r["label"] for r in c.orderBy("code").collect()) for c in codes]
    coded = [code_labels(df, c) for df, c in zip((vertices, edges), codes, strict=True)]
    graphs = nest(*coded, directed)
    return Collection(space.keep(graphs) if keep else graphs, *names)


#: Words that one array pass of whole_words takes, but for a longer document.
WORDS = 200_000
#: Documents that cross to Python at a time.
ROWS = 500


def _chains(b: pa.RecordBatch, named: pa.Array) -> pa.RecordBatch:
    """Graphs of rows (graph_id, ws: words, beyond: codes, in order of first place, for those words that `named` has not)."""
    ids, ws, beyond = b.columns
    row, words = np.repeat(np.arange(b.num_rows), np.asarray(ws.value_lengths(), np.int64)), ws.flatten()
    known = pc.unique(words)
    known = known.take(pc.array_sort_indices(known))
    keys, seen, place = np.unique(row * len(known) + np.asarray(pc.index_in(words, value_set=known), np.int64), return_index=True, return_inverse=True)
    at, kind = np.divmod(keys, max(len(known), 1))
    sizes = np.bincount(at, minlength=b.num_rows)
    x, y = place[:-1], place[1:]
    near = (row[:-1] == row[1:]) & (x != y)
    u, v = np.divmod(np.unique(np.minimum(x, y)[near] * len(keys) + np.maximum(x, y)[near]), max(len(keys), 1))
    code = np.asarray(pc.fill_null(pc.index_in(known, value_set=named), -1), np.int32)[kind]
    rest = np.empty(len(keys), np.int32)
    rest[np.argsort(seen)] = np.asarray(beyond.flatten(), np.int32)
    code = np.where(code < 0, rest, code)
    first = (np.cumsum(sizes) - sizes)[at[u]]
    ends = pa.StructArray.from_arrays([pa.array(c.astype(np.int32)) for c in (u - first, v - first, 0 * u)], ["u", "v", "l"])
    cuts = lambda n: pa.array(np.append(0, np.cumsum(n)).astype(np.int32))
    lists = [pa.ListArray.from_arrays(cuts(sizes), pa.array(code)), pa.ListArray.from_arrays(cuts(np.bincount(at[u], minlength=len(sizes))), ends)]
    return pa.RecordBatch.from_arrays([ids, *lists], ["graph_id", "v_labels", "edges"])


def whole_words(spark: SparkSession, sf_dir: str) -> Collection | None:
    """The word_whole collection where each document is one row: rows as from the long forms, but each graph is built from its row, so that only
    counts of words cross machines and no long form is written. None if an id is null or repeated, as such rows make one graph together."""
    docs = table(spark, sf_dir, "documents")
    if not docs.groupBy("doc_id").count().where("`count` > 1 OR doc_id IS NULL").isEmpty():
        return None
    space = Workspace(spark)
    rows = docs.select(F.col("doc_id").alias("graph_id"), F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0)).alias("ws")).where(F.size("ws") > 0)
    codes = space.keep(rank_codes(rows.select(F.explode(F.array_distinct("ws")).alias("label"))))
    names = Names(r["label"] for r in codes.orderBy("code").collect())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        named = pa.array(list(names), pa.string())
        for b in batches:
            part = np.cumsum(np.asarray(b["ws"].value_lengths(), np.int64)) // WORDS
            cuts = np.flatnonzero(np.diff(part, prepend=-1)).tolist() if b.num_rows else []
            for lo, hi in zip(cuts, [*cuts[1:], b.num_rows], strict=True) if cuts else ():
                yield _chains(b.slice(lo, hi - lo), named)

    coded = rows.withColumn("beyond", F.transform(F.array_distinct("ws"), lambda w: _beyond(w).cast("int")))
    graphs = coded.mapInArrow(run, f"graph_id {docs.schema['doc_id'].dataType.simpleString()}, v_labels array<int>, edges array<struct<u:int,v:int,l:int>>")
    batch = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(batch)
    spark.conf.set(batch, str(min(int(before), ROWS) if int(before) > 0 else ROWS))  # whole texts: the usual 10,000 would fill an executor
    try:
        return Collection(space.keep(graphs), names, Names(["n"]))
    finally:
        spark.conf.set(batch, before)


def collection(spark: SparkSession, sf_dir: str, name: str, detail: str = "medium", directed: bool = False) -> Collection:
    if name == "word_whole" and (found := whole_words(spark, sf_dir)):
        return found
    if name in NESTED:
        built = Workspace(spark).keep(NESTED[name](spark, sf_dir))
        return from_long(nested_vertices(built), nested_edges(built), directed=directed)
    return from_long(vertices_of(spark, sf_dir, name, detail), edges_of(spark, sf_dir, name, detail), directed=directed)


def duck_long(name: str, detail: str = "medium") -> tuple[str, str, str]:
    return tuple(both(x) for x in long_sql(name, True, detail))  # type: ignore[return-value]


__all__ = ["NAMES", "Collection", "collection", "from_long"]
