"""Column and SQL functions on patterns and keys."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from . import canon, pack

GRAPH = "struct<v_labels:array<int>,edges:array<struct<u:int,v:int,l:int>>>"


def _graph(labels, edges):
    return tuple(map(int, labels)), tuple((int(e["u"]), int(e["v"]), int(e["l"])) for e in edges)


def lower_codes(packed: bool = True, directed: bool = False):
    """Column function: keys of the connected patterns with one edge less."""
    @F.pandas_udf("array<binary>")
    def lower(codes: pd.Series) -> pd.Series:
        out = []
        for c in codes:
            ps = canon.one_edge_less(pack.pattern_of(bytes(c), packed, directed), directed)
            out.append([pack.key(p, packed, directed) for p in sorted(ps)])
        return pd.Series(out)

    return lower


def contains_udf(directed: bool = False):
    """Column function (code, v_labels, edges) -> whether the graph contains the pattern."""
    @F.pandas_udf("boolean")
    def contains(code: pd.Series, labels: pd.Series, edges: pd.Series) -> pd.Series:
        known: dict[bytes, tuple] = {}
        out = []
        for c, ls, es in zip(code, labels, edges, strict=True):
            p = known.setdefault(bytes(c), pack.decode(bytes(c), directed))
            g = canon.view(*_graph(ls, es), directed)
            out.append(canon.may_contain(canon.view(*p, directed), g) and canon.contains(p, g, directed))
        return pd.Series(out, dtype=bool)

    return contains


def encode_udf():
    """Column function (v_labels, edges) of a connected pattern -> packed key of its normal form."""
    @F.pandas_udf("binary")
    def encode(labels: pd.Series, edges: pd.Series) -> pd.Series:
        return pd.Series([pack.key_of(*_graph(ls, es)) for ls, es in zip(labels, edges, strict=True)])

    return encode


def decode_udf():
    """Column function: packed key -> pattern as struct of v_labels and edges."""
    @F.pandas_udf(GRAPH)
    def decode(code: pd.Series) -> pd.DataFrame:
        ps = [pack.decode(bytes(c)) for c in code]
        return pd.DataFrame({"v_labels": [list(p[0]) for p in ps], "edges": [[dict(zip("uvl", e, strict=True)) for e in p[1]] for p in ps]})

    return decode


@F.udtf(returnType="u_of int, vertex int")
class MatchRows:
    """Table function (code, v_labels, edges): one row per pattern vertex of every match."""

    def eval(self, code: bytes, v_labels: list, edges: list):
        for m in canon.matches(pack.decode(bytes(code)), canon.view(*_graph(v_labels, edges))):
            yield from enumerate(m)


@F.udtf(returnType="lower binary")
class OneEdgeDeletions:
    """Table function (code): keys of the connected patterns with one edge less."""

    def eval(self, code: bytes):
        for p in sorted(canon.one_edge_less(pack.decode(bytes(code)))):
            yield (pack.encode(p),)


@F.udtf(returnType="code binary, n_edges int")
class SubPatterns:
    """Table function (v_labels, edges, max_edges): every connected sub-pattern of a graph."""

    def eval(self, v_labels: list, edges: list, max_edges: int):
        from ..operators.localminer import sub_patterns

        for p in sub_patterns(*_graph(v_labels, edges), max_edges):
            yield pack.encode(p), len(p[1])


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    spark.udf.register("motif_pack", encode_udf())
    spark.udf.register("motif_unpack", decode_udf())
    spark.udf.register("motif_contains", contains_udf())
    spark.udtf.register("match_rows", MatchRows)
    spark.udtf.register("one_edge_deletions", OneEdgeDeletions)
    spark.udtf.register("sub_patterns", SubPatterns)


def fold_sql(digits, top):
    """Base folding as a column expression for short vectors: agrees with pack.fold."""
    base = (top + 1).cast("decimal(38,0)")
    return F.aggregate(F.reverse(digits), F.lit(0).cast("decimal(38,0)"), lambda acc, d: (acc * base + d).cast("decimal(38,0)"))
