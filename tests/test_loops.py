import pytest
from pyspark.sql import functions as F

from loopsql.apps import graphs
from loopsql.apps.kmeans import kmeans
from loopsql.apps.nmf import nation_brand, nmf, objective
from loopsql.apps.pagerank import SIMPLE, pagerank, walk_tables
from loopsql.apps.reachability import components
from loopsql.baselines import handwritten
from loopsql.baselines.structure_shuffle import shuffled_rows
from loopsql.baselines.structure_shuffle import start as structure_start
from loopsql.execution import run_loop, run_sql_loop
from loopsql.execution.scope import loop_settings, settings
from loopsql.functions.vectors import assign_blocks, embeddings
from loopsql.incremental.filters import AdaptiveFreeze, CarryFilter, NoFilter, ThresholdFilter
from loopsql.lang import parse_program
from loopsql.measures.clustering import centroid_error, diameter, inertia
from loopsql.measures.error import avg_error, drop_bound, l1_error, nines, spearman_topk
from loopsql.plans.inspect import exchanges

G4 = [(1, 2), (1, 3), (2, 3), (3, 1), (4, 3)]


@pytest.fixture(scope="module")
def g4(spark):
    return spark.createDataFrame(G4, "src long, dest long")


@pytest.fixture(scope="module")
def parts(spark, data):
    return graphs.part_seq(spark.read.parquet(f"{data}/lineitem.parquet")).persist()


def scores(df):
    return {r["id"]: pytest.approx(r["score"], abs=1e-12) for r in df.collect()}


@pytest.mark.parametrize("level", ["default", "view"])
def test_simple_steps_by_hand(g4, level):
    """Node 4 has no incoming link and leaves the table, so the copy of the scores must stay."""
    one = pagerank(g4, "simple", level=level, iterations=1).df
    assert scores(one) == {1: 0.25, 2: 0.125, 3: 0.625}
    assert scores(pagerank(g4, "simple", level=level, iterations=2).df) == {1: 0.625, 2: 0.125, 3: 0.25}


def test_unstable_keys_are_not_incremental(g4):
    out = pagerank(g4, "simple", level="view+inc", iterations=2)
    assert out.mode == "view+inc (fallback)" and "changes the keys" in out.notes[-1]
    assert scores(out.df) == {1: 0.625, 2: 0.125, 3: 0.25}


@pytest.mark.parametrize("level", ["default", "view", "view+inc"])
def test_damped_steps_by_hand(g4, level):
    assert scores(pagerank(g4, level=level, iterations=2).df) == {1: 0.5209375, 2: 0.14375, 3: 0.2978125, 4: 0.0375}
    assert scores(pagerank(g4, level=level, iterations=3).df) == {1: 0.290640625, 2: 0.2588984375, 3: 0.4129609375, 4: 0.0375}


def test_levels_agree_and_take_equal_iterations(parts):
    runs = {level: pagerank(parts, level=level, eps_frac=0.001) for level in ("default", "view", "view+inc")}
    assert len({r.iterations for r in runs.values()}) == 1
    assert [h.unconverged for h in runs["view"].history] == [h.unconverged for h in runs["view+inc"].history]
    for r in runs.values():
        assert l1_error(r.df, runs["default"].df) < 1e-9


def test_applied_stop_takes_one_round_more(parts):
    a, b = pagerank(parts, level="view+inc"), pagerank(parts, level="view+inc", stop_on="applied")
    assert b.iterations == a.iterations + 1


@pytest.mark.parametrize("store", ["dfs", "checkpoint"])
def test_stores_agree(parts, store):
    assert l1_error(pagerank(parts, store=store).df, pagerank(parts).df) < 1e-12


def test_filter_is_fast_and_nearly_right(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    words = graphs.word_succ(docs.where("doc_id % 5 = 0")).persist()  # a small graph of the same shape
    n = graphs.nodes(words).count()
    exact = pagerank(words, eps_frac=0.01)
    ref = pagerank(words, eps_frac=0.0003).df.persist()
    coarse, fine = (pagerank(words, eps_frac=f, level="view+inc", filter=ThresholdFilter(f / n)) for f in (0.01, 0.001))
    assert coarse.iterations < exact.iterations and sum(h.delta_rows for h in coarse.history) < n * exact.iterations
    errors = [avg_error(r.df, ref, "initial") for r in (coarse, fine)]
    assert errors[1] < errors[0] < 0.02
    assert l1_error(coarse.df, ref) <= drop_bound(coarse.history, 0.85) + l1_error(exact.df, ref)
    rho = [spearman_topk(r.df, ref) for r in (coarse, fine)]
    assert 0.999 < rho[1] and rho[0] <= rho[1] and nines(rho[1]) >= nines(rho[0])


def test_carried_deltas_lose_less(parts):
    n = graphs.nodes(parts).count()
    ref = pagerank(parts, eps_frac=1e-5, level="view+inc").df.persist()
    drop, carry = (pagerank(parts, eps_frac=0.02, level="view+inc", filter=f(0.02 / n)) for f in (ThresholdFilter, CarryFilter))
    assert avg_error(carry.df, ref, "initial") <= avg_error(drop.df, ref, "initial")


def test_uniform_dangling_mass(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (1, 3)], "src long, dest long")  # node 3 has no link
    got = {r["id"]: r["score"] for r in pagerank(edges, eps=1e-12, dangling="uniform").df.collect()}
    x = {1: 1 / 3, 2: 1 / 3, 3: 1 / 3}
    for _ in range(200):
        lost = x[3] / 3
        x = {1: 0.05 + 0.85 * lost, 2: 0.05 + 0.85 * (x[1] / 2 + lost), 3: 0.05 + 0.85 * (x[1] / 2 + x[2] + lost)}
    assert got == {k: pytest.approx(v, abs=1e-9) for k, v in x.items()}


def test_step_has_one_shuffle(spark, parts):
    """Views and scores lie by the join key: only the aggregation moves rows."""
    from loopsql.algebra.lower import Lowering
    from loopsql.execution.store import Store
    from loopsql.rewrite import optimize

    base, _ = walk_tables(parts, None)
    p = optimize(parse_program(SIMPLE.format(eps=0.1, most=9))).program
    with loop_settings(spark, 4), settings(spark, spark__sql__autoBroadcastJoinThreshold="-1"):  # tables as if they were large
        lower, keeper = Lowering(dict(base)), Store(spark)
        for name, q in p.inits:
            df = lower(q)
            lower.tables[name] = keeper.put(name, df.repartition(4, "node")) if name == "state" else keeper.view(name, df, p.views.get(name, ()), 4)
        with_view = lower(p.steps[0].query)
        with_view.collect()
        given = parse_program(SIMPLE.format(eps=0.1, most=9))
        for name, q in given.inits:
            lower.tables[name] = keeper.put(name, lower(q))
        lower.tables["flow"] = lower(given.steps[0].query)
        default = lower(given.steps[1].query)
        default.collect()
        assert exchanges(with_view) == 1 < exchanges(default)
        keeper.release()


@pytest.mark.parametrize("level", ["view", "view+inc"])
def test_hubs_are_dealt_out(spark, level):
    """A node with most of the arcs, in views that call any key of over ten rows a hub."""
    edges = spark.range(2, 300).selectExpr("1L as src", "id as dest").unionAll(spark.range(2, 300).selectExpr("id as src", "1L + id % 3 as dest").where("src <> dest"))
    plain, split = (pagerank(edges, level=level, iterations=4, hub_rows=n).df for n in (10**9, 10))
    assert l1_error(plain, split) < 1e-12 and split.count() == 299


def test_frozen_keys(parts):
    """A frozen key passes nothing on until the check, and the result stays near."""
    n = graphs.nodes(parts).count()
    ref = pagerank(parts, eps_frac=1e-5, level="view+inc").df.persist()
    out = pagerank(parts, eps_frac=0.02, level="view+inc", filter=AdaptiveFreeze(0.02 / n, 3))
    assert avg_error(out.df, ref, "initial") < 0.05 and out.history[0].rows_shuffled > 0


def test_structure_is_shuffled_by_the_baseline(parts):
    shares, structure = shuffled_rows(structure_start(parts))
    assert shares == parts.count() and structure == graphs.nodes(parts).count()


def test_long_loops_stay_flat(g4):
    out = pagerank(g4, level="view", iterations=20)
    times = [h.seconds for h in out.history]
    assert sorted(times[-8:])[4] < 3 * sorted(times[:8])[4] + 0.5


def test_own_sql_loop(spark):
    """A loop of another kind: values halve until they are small."""
    t = spark.createDataFrame([(1, 8.0), (2, 1.0)], "k long, v double")
    text = "initialize x = t; iterate set x = select k, v / 2 as v from x; until |new.v - old.v| < 0.6 on x return select k, v from x;"
    out = run_sql_loop(spark, text, {"t": t}, keys={"t": ("k",)})
    assert {r.k: r.v for r in out.df.collect()} == {1: 0.5, 2: 0.0625} and out.iterations == 4
    assert out.history_frame().count() == 4
    with pytest.raises(ValueError):
        run_loop(spark, parse_program(text, {"t": ("k", "v")}, {}), {"t": t})


P4 = [(1, [0.0, 0.0]), (2, [0.0, 2.0]), (3, [10.0, 0.0]), (4, [10.0, 2.0])]


@pytest.mark.parametrize("level", ["default", "view", "view+inc"])
def test_clusters_by_hand(spark, level):
    points = spark.createDataFrame([*P4, (5, [5.0, 1.0])], "id long, pos array<double>")
    init = spark.createDataFrame([(1, [0.0, 0.0]), (2, [10.0, 0.0]), (3, [100.0, 100.0])], "id long, pos array<double>")
    out = kmeans(points, eps=0.01, init=init, level=level)
    got = {r.id: list(r.pos) for r in out.df.collect()}
    assert got == {1: pytest.approx([5 / 3, 1.0]), 2: pytest.approx([10.0, 1.0])}  # the tie goes to 1, the empty cluster goes


def test_incremental_clusters(spark, data):
    points = embeddings(spark.read.parquet(f"{data}/embeddings.parquet")).persist()
    plain, inc = kmeans(points, 10, 1e-3), kmeans(points, 10, 1e-3, level="view+inc")
    assert plain.iterations == inc.iterations and centroid_error(inc.df, plain.df) < 1e-9
    assert [h.unconverged for h in plain.history] == [h.unconverged for h in inc.history]
    assert sum(h.fallback_keys for h in inc.history) > 0 and inc.history[-1].delta_rows < 500
    loose = kmeans(points, 10, 1e-2, level="view+inc", filter=ThresholdFilter(1e-2))
    assert centroid_error(loose.df, plain.df) < 0.2 * diameter(points)
    assert inertia(points, loose.df) < 1.05 * inertia(points, plain.df)
    import numpy as np

    rows = plain.df.collect()
    blocks = {r.id: r.cid for r in assign_blocks(points, np.array([r.id for r in rows]), np.array([list(r.pos) for r in rows])).collect()}
    want = {r.id: r.cid for r in inc.assignments.collect()}
    assert sum(blocks[i] != want[i] for i in want) <= 2
    hand = handwritten.kmeans(points, points.orderBy("id").limit(10).selectExpr("id + 1 as id", "pos"), 3)
    assert hand.count() == 10


def test_factorisation(spark, data):
    m = nation_brand(*(spark.read.parquet(f"{data}/{t}.parquet") for t in ("customer", "orders", "lineitem", "part"))).persist()
    errors = [objective(m, nmf(m, 3, n), 3) for n in (1, 3)]
    assert errors[1] < errors[0]
    skipping = nmf(m, 3, 6, eps=0.05, level="view+inc")
    assert "fallback" in skipping.mode and objective(m, skipping, 3) < 1.2 * errors[1]


def test_components(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (9, 8)], "src long, dest long")
    assert {r.id: r.component for r in components(edges).collect()} == {1: 1, 2: 1, 3: 1, 8: 8, 9: 8}


def test_no_filter_is_exact(parts):
    assert l1_error(pagerank(parts, level="view+inc", filter=NoFilter()).df, pagerank(parts).df) < 1e-9
    assert parts.agg(F.count("*")).first()[0] == 2736
