from pyspark.sql import functions as F

from loopsql.incremental.groupby_rules import Grouping
from loopsql.sources import readers, writers
from loopsql.streaming.insert_views import MaintainedView, windowed_counts


def test_text_sources(spark, tmp_path):
    (tmp_path / "edges.txt").write_text("# a comment\n1 2\n2\t3\nbroken\n4 x\n")
    assert sorted(map(tuple, readers.edge_list(spark, str(tmp_path / "edges.txt")).collect())) == [(1, 2), (2, 3)]
    (tmp_path / "dense.csv").write_text("1, 0.5, 2\n2,1,1\n")
    assert [list(r.pos) for r in readers.dense_vectors(spark, str(tmp_path / "dense.csv")).orderBy("id").collect()] == [[0.5, 2.0], [1.0, 1.0]]
    (tmp_path / "sparse.txt").write_text("1 1:0.5 3:2\n0 2:1\n")
    assert sorted((r.label, list(r.pos)) for r in readers.sparse_vectors(spark, str(tmp_path / "sparse.txt"), 3).collect()) == [(0.0, [0.0, 1.0, 0.0]), (1.0, [0.5, 0.0, 2.0])]


def test_named_tables_and_writers(spark, data, tmp_path):
    found = readers.tables(spark, data, "nation", "region")
    assert found["nation"].count() == 25
    writers.save(found["region"], str(tmp_path / "r"), "json")
    assert spark.read.json(str(tmp_path / "r")).count() == 5


def test_stream_of_insertions(spark, data, tmp_path):
    events = spark.read.parquet(f"{data}/events.parquet").select("user_id", "value", "ts")
    for k in range(3):
        events.where(f"user_id % 3 = {k}").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    g = Grouping(("user_id",), (("total", "sum", "value"), ("most", "max", "value"), ("mean", "avg", "value")))
    view = MaintainedView(spark, f"{tmp_path}/view", g)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    view.follow(stream, f"{tmp_path}/cp").awaitTermination(120)
    got = {r.user_id: (round(r.total, 6), r.most, round(r.mean, 6)) for r in view.result().collect()}
    want = events.groupBy("user_id").agg(F.sum("value"), F.max("value"), F.avg("value")).collect()
    assert got == {r[0]: (round(r[1], 6), r[2], round(r[3], 6)) for r in want}
    before = view._done()
    view.insert(events, before)  # a batch that is delivered again
    assert view._done() == before


def test_windows_over_streams(spark, data, tmp_path):
    events = spark.read.parquet(f"{data}/events.parquet").select("ts", "event_type")
    events.coalesce(1).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(events.schema).parquet(f"{tmp_path}/in")
    q = windowed_counts(stream, "ts", "1 day", "1 hour", "event_type").writeStream.format("memory").queryName("days").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination(60)
    assert spark.table("days").agg(F.sum("n")).first()[0] == events.count()


def test_entry_points_without_the_corpus_subpackage(monkeypatch):
    import importlib
    import sys

    import __spark_entry__

    names = set(__spark_entry__.queries())
    for m in [m for m in sys.modules if m.startswith("loopsql.llm")]:
        monkeypatch.delitem(sys.modules, m)
    monkeypatch.setitem(sys.modules, "loopsql.llm", None)
    bare = importlib.reload(__spark_entry__)
    left = set(bare.queries())
    assert left <= names and "pagerank_damped_view" in left and set(bare.oracle_sql()) <= left
    assert not [n for n in left if n.startswith("op") and n[2].isdigit()] and "pipeline" not in left
    monkeypatch.undo()
    importlib.reload(__spark_entry__)
