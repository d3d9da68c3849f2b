"""Runs side by side: the rounds that they share, and loops on long vectors."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from loopsql.apps.kmeans import TEXT, kmeans
from loopsql.apps.pagerank import pagerank
from loopsql.execution.runner import read_once
from loopsql.functions.vectors import embeddings, group_vectors
from loopsql.lang.parser import parse_program
from loopsql.measures import compare
from loopsql.measures.error import avg_error, spearman_topk
from loopsql.sources.readers import table


def test_long_vectors_are_grouped_as_by_avg(spark):
    """Nulls, short vectors and null keys as ``avg`` takes them, over many blocks."""
    rng = np.random.default_rng(3)
    rows = []
    for i in range(400):
        pos = [float(x) for x in rng.normal(size=20)]
        if i % 7 == 0:
            pos[3] = None
        if i % 50 == 1:
            pos = pos[:5]
        rows.append((None if i % 11 == 0 else int(i % 5), "ab"[i % 2], None if i % 60 == 2 else pos))
    df = spark.createDataFrame(rows + [(9, "a", None)], "k long, w string, pos array<double>").repartition(6)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = {(r["k"], r["w"]): (r["m"], r["t"]) for r in group_vectors(df, ["k", "w"], {"m": ("avg", "pos"), "t": ("sum", "pos")}, 20).collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    wide = df.groupBy("k", "w").agg(F.array(*[F.avg(F.get("pos", F.lit(i))) for i in range(20)]).alias("m"), F.array(*[F.sum(F.get("pos", F.lit(i))) for i in range(20)]).alias("t")).collect()
    assert len(got) == len(wide) == 13
    for r in wide:
        for mine, theirs in zip(got[r["k"], r["w"]], (r["m"], r["t"]), strict=True):
            assert [x is None for x in mine] == [x is None for x in theirs]
            assert np.allclose([x or 0.0 for x in mine], [x or 0.0 for x in theirs], atol=1e-12)


@pytest.mark.parametrize("level", ["default", "view"])
def test_plain_clustering_of_long_vectors(spark, data, level):
    """The centers are those of numpy; they are local rows, and with views no version of the members is kept."""
    points = embeddings(table(spark, data, "embeddings")).persist()
    x = np.array([r["pos"] for r in points.orderBy("id").collect()])
    out = kmeans(points, 5, 1e-9, level=level, iterations=4)
    centers = x[:5]
    for _ in range(4):
        near = ((x[:, None, :] - centers[None]) ** 2).sum(axis=2).argmin(axis=1)
        centers = np.array([x[near == i].mean(axis=0) for i in range(len(centers))])
    assert np.allclose([r["pos"] for r in out.df.orderBy("id").collect()], centers)
    if level == "view":
        assert len({h.storage_bytes for h in out.history}) == 1
    points.unpersist()


def test_members_are_not_kept(spark):
    assert read_once(parse_program(TEXT.format(eps=0.1, most=9))) == {"member"}


def test_sweep_runs_the_plain_loop_once(spark, monkeypatch):
    """The plain loops of all thresholds come from the reference run, equal to runs of their own; names are hashed and equal ones rank by name."""
    edges = spark.createDataFrame([("a", "b"), ("a", "c"), ("b", "c"), ("c", "a"), ("d", "c")], "src string, dest string")
    seen = []

    def counted(*args, **options):
        seen.append((options.get("level", "view"), args[0].dtypes[0][1]))
        return pagerank(*args, **options)

    monkeypatch.setattr(compare, "pagerank", counted)
    rows = compare.eps_sweep(edges, (0.1,), reference=0.02, k=4).collect()
    assert seen == [("view", "bigint"), ("view+inc", "bigint")]
    own = pagerank(edges, eps_frac=0.1)
    ref = pagerank(edges, eps_frac=0.02)
    plain = rows[0]
    assert (plain["level"], plain["iterations"]) == ("view", own.iterations) and own.iterations < ref.iterations
    assert plain["avg_error_rel"] == pytest.approx(avg_error(own.df, ref.df))
    assert plain["avg_error_init"] == pytest.approx(avg_error(own.df, ref.df, "initial"))
    assert plain["spearman"] == spearman_topk(own.df, ref.df, 4)
