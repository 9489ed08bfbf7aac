"""Collections written and read again in every format."""

from pyspark.sql import functions as F

from motifs.operators.partition import assign_random
from motifs.sources import formats

ROWS = [(1, [0, 1, 1], [(0, 1, 0), (1, 2, 3)]), (2, [5], []), (30, [0, 0], [(0, 1, 1)])]


def same(df):
    return sorted((r["graph_id"], list(r["v_labels"]), [tuple(e) for e in r["edges"]]) for r in df.collect()) == ROWS


def test_transaction_text(spark, tmp_path):
    graphs = spark.createDataFrame(ROWS, formats.GRAPH)
    formats.write_transactions(graphs.coalesce(1), str(tmp_path / "a"))
    assert same(formats.read_transactions(spark, str(tmp_path / "a")))
    formats.register(spark)
    files = ",".join(str(p) for p in (tmp_path / "a").glob("part-*"))
    assert same(spark.read.format("graph_text").load(files))
    graphs.write.format("graph_text").mode("append").save(str(tmp_path / "b"))
    assert same(formats.read_transactions(spark, str(tmp_path / "b")))
    assert same(spark.read.format("graph_text").option("range_bytes", "7").load(files))  # graphs begin and end in any stretch
    assert same(spark.read.format("graph_text").load(str(tmp_path / "b")))
    graphs.write.format("graph_text").mode("overwrite").save(str(tmp_path / "b"))
    assert same(formats.read_transactions(spark, str(tmp_path / "b"))) and not list((tmp_path / "b").glob("_temporary*"))


def test_writer_leaves_out_tasks_that_were_not_committed(tmp_path):
    class Row:
        graph_id, v_labels, edges = 1, [0], []

    writer = formats._Writer({"path": str(tmp_path / "w")}, False)
    writer.write([Row])  # a lost attempt
    writer.commit([writer.write([Row])])
    assert len(list((tmp_path / "w").iterdir())) == 1
    writer = formats._Writer({"path": str(tmp_path / "w")}, False)
    writer.write([Row])
    writer.abort([])
    assert len(list((tmp_path / "w").iterdir())) == 1


def test_nested_and_long_formats(spark, tmp_path):
    graphs = spark.createDataFrame(ROWS, formats.GRAPH)
    for kind in ("parquet", "orc"):
        graphs.write.format(kind).save(str(tmp_path / kind))
        assert same(formats.read_graphs(spark, str(tmp_path / kind), kind))
    formats.write_graphs(assign_random(graphs, 40), str(tmp_path / "p"))
    assert same(spark.read.parquet(str(tmp_path / "p")))
    (tmp_path / "e.csv").write_text("graph_id,u,v,label\n1,0,1,x\n2,oops,1,y\n")
    got = formats.read_edge_lists(spark, str(tmp_path / "e.csv")).cache()
    assert got.where("_bad IS NULL").count() == 1 and got.where("_bad IS NOT NULL").count() == 1
    (tmp_path / "e.json").write_text('{"graph_id":1,"u":0,"v":1,"label":"x"}\n')
    assert formats.read_edge_lists(spark, str(tmp_path / "e.json"), "json").select(F.max("label")).first()[0] == "x"
