"""Files, table functions, streams, measures and the driver's contract."""

import subprocess
import sys

import pytest
from joingraph import measure
from joingraph.functions import ids, web
from joingraph.graph import PropertyGraph
from joingraph.sources import build, io
from joingraph.streaming import events
from pyspark.sql import Window
from pyspark.sql import functions as F

ROOT = __file__.rsplit("/tests/", 1)[0]


def test_edge_list_and_graph_files(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# a comment\n1 2\n2\t3 0.5\nbad line\n3,1\n\n")
    g, bad = io.read_edge_list(spark, str(tmp_path / "e.txt"), str(tmp_path / "bad"))
    assert bad == 1 and spark.read.text(str(tmp_path / "bad")).first().value == "bad line"
    assert sorted(map(tuple, g.edges.select("src", "dst").collect())) == [(1, 2), (2, 3), (3, 1)]
    facts = io.write_graph(g.place(parts=2), str(tmp_path / "g"))
    back = io.load_graph(spark, str(tmp_path / "g"))
    assert facts["edges"] == 3 and sorted(map(tuple, back.edges.select("src", "dst").collect())) == [(1, 2), (2, 3), (3, 1)]
    assert back.routed().count() == g.place(parts=2).routed().count()
    assert io.load_step(spark, str(tmp_path / "steps")) is None
    for step in (1, 2):
        io.save_step(spark.range(step), str(tmp_path / "steps"), step)
    state, step = io.load_step(spark, str(tmp_path / "steps"))
    assert step == 2 and state.count() == 2


def test_table_functions(spark):
    web.register(spark)
    ids.register(spark)
    assert [tuple(r) for r in spark.sql("""SELECT * FROM parse_links('<a href="/x">one <b>two</b></a><a class="k" href="/y">z</a>')""").collect()] == [("one two", "/x"), ("z", "/y")]
    assert [tuple(r) for r in spark.sql("SELECT * FROM edge_lines('1 2\n# no\nx y\n3 4')").collect()] == [(1, 2), (3, 4)]
    assert spark.sql("SELECT vertex_id(3, 5) AS v, placement_mix(1) AS m").first().v == 3 * ids.SPAN + 5


def run(query):
    q = query.start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()


@pytest.fixture(scope="module")
def stream_dir(spark, small, tmp_path_factory):
    out = str(tmp_path_factory.mktemp("events"))
    e = spark.read.parquet(f"{small}/events.parquet")
    third = e.withColumn("k", F.ntile(3).over(Window.orderBy("ts")))
    for k in range(3):
        third.where(F.col("k") == k + 1).drop("k").coalesce(1).write.mode("append").parquet(out)
    return out


def test_streams(spark, small, stream_dir, tmp_path):
    batch = spark.read.parquet(f"{small}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    stream = events.read_events(spark, stream_dir, late="40 days")
    for name, f, mode in (("deg", events.degrees_by_window, "complete"), ("ses", events.sessions, "complete")):
        run(f(stream).writeStream.format("memory").queryName(name).outputMode(mode))
        assert sorted(map(tuple, spark.table(name).collect())) == sorted(map(tuple, f(batch).collect()))
    run(events.running_degrees(stream).writeStream.format("memory").queryName("run").outputMode("update"))
    last = spark.table("run").groupBy("user_id").agg(F.max("degree").alias("n"))
    assert sorted(map(tuple, last.collect())) == sorted(map(tuple, batch.groupBy("user_id").count().collect()))
    run(events.click_purchase_edges(stream).writeStream.format("memory").queryName("cp").outputMode("append"))
    assert sorted(map(tuple, spark.table("cp").collect())) == sorted(map(tuple, events.click_purchase_edges(batch).collect()))
    run(events.distinct_events(stream).writeStream.format("memory").queryName("once").outputMode("append"))
    assert spark.table("once").count() == batch.count()


def test_components_of_a_growing_graph(spark):
    old = spark.createDataFrame([(1, 1), (2, 1), (5, 5), (6, 5), (9, 9)], "id long, label long")
    new = spark.createDataFrame([(2, 6), (9, 12)], "src long, dst long")
    got = {r.id: r.label for r in events.merge_components(old, new).collect()}
    assert got == {1: 1, 2: 1, 5: 1, 6: 1, 9: 9, 12: 9}


def test_measures(spark, small):
    g = build.geo(spark, small).place(parts=4)
    assert measure.runtime(lambda: g.edges, 2)["mean"] > 0
    table = measure.communication(g, [4, 16], ["grid", "source"]).collect()
    assert len(table) == 4 and all(r.edges == g.edges.count() for r in table)
    mirrors = g.routed().select("pid", "id", F.lit(1.0).alias("rank"))
    assert measure.encoding(mirrors).first().column_gain > 0
    assert 1 <= measure.id_bytes(g.vertices) <= 9


def test_contract(spark):
    import __spark_entry__ as entry

    assert isinstance(PropertyGraph, type) and entry.entry(spark).count() == 10
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_nothing_needs_the_text_operators():
    code = "import sys; sys.modules['joingraph.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; print(sum(n.startswith('op') or n == 'pipeline' for n in e.queries()), len(e.queries()) > 90)"
    out = subprocess.run([sys.executable, "-c", code], cwd=ROOT, capture_output=True, text=True, timeout=120)
    assert out.stdout.split() == ["0", "True"], out.stderr[-500:]
