from decimal import Decimal

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from loopsql.algebra.sql import Tokens, read_or
from loopsql.incremental import reassign as re_set
from loopsql.incremental import rules
from loopsql.incremental.groupby_rules import Grouping, register_aggregate
from loopsql.incremental.rules import NotDistributive, Updated
from loopsql.incremental.update_algebra import apply_update, delete, detect_delta, diff, insert


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.fixture(scope="module")
def base(spark):
    return spark.createDataFrame([("a", 10, "x"), ("b", 20, "y")], "k string, m int, e string")


def test_sparse_update_keeps_other_tuples(spark, base):
    delta = spark.createDataFrame([("a", 5, "z"), ("c", 1, "n")], "k string, m int, e string")
    assert rows(apply_update(base, delta, ["k"], ["m", "e"])) == [("a", 15, "z"), ("b", 20, "y")]
    new = apply_update(base, delta, ["k"], ["m", "e"], grow=True)
    assert rows(new) == [("a", 15, "z"), ("b", 20, "y"), ("c", 1, "n")]
    assert rows(detect_delta(new, base, ["k"], ["m", "e"])) == [("a", 5, "z"), ("c", 1, "n")]
    assert rows(diff(new, base, ["k"], ["m"])) == [("a", 5), ("b", 0), ("c", 1)]


def test_missing_keys_count_as_zero(spark, base):
    old = spark.createDataFrame([("a", 4), ("d", 7)], "k string, m int")
    assert rows(diff(base.select("k", "m"), old, ["k"], ["m"])) == [("a", 6), ("b", 20), ("d", -7)]


def test_insert_and_delete(spark, base):
    both = insert(base, base)
    assert both.count() == 4 and rows(delete(both, base)) == rows(base)
    assert rows(delete(base, spark.createDataFrame([("a",)], "k string"), ["k"])) == [("b", 20, "y")]


def test_arrays_add_by_element(spark):
    t = spark.createDataFrame([(1, [1.0, 2.0])], "k int, v array<double>")
    d = spark.createDataFrame([(1, [0.5, -2.0])], "k int, v array<double>")
    new = apply_update(t, d, ["k"], ["v"])
    assert rows(new) == [(1, [1.5, 0.0])] and rows(diff(new, t, ["k"], ["v"])) == [(1, [0.5, -2.0])]


@settings(max_examples=5, deadline=None)
@given(st.dictionaries(st.integers(0, 9), st.integers(-999, 999), max_size=8), st.dictionaries(st.integers(0, 9), st.integers(-999, 999), max_size=8))
def test_difference_and_update_are_inverse(spark, a, b):
    frame = lambda d: spark.createDataFrame([(k, Decimal(v) / 100) for k, v in d.items()], "k int, m decimal(12,2)")
    t, s = frame(a), frame(b)
    back = apply_update(s, diff(t, s, ["k"], ["m"]), ["k"], ["m"], grow=True)
    assert {k: v for k, v in rows(back) if k in a} == {k: Decimal(v) / 100 for k, v in a.items()}


def test_side_conditions(spark, base):
    u = Updated(base, base.select("k", F.lit(1).alias("m")).limit(1), ("k",), ("m",))
    with pytest.raises(NotDistributive):
        rules.select(u, F.col("m") > 1, {"m"})
    with pytest.raises(NotDistributive):
        rules.join(u, base, ["m"])
    with pytest.raises(NotDistributive):
        rules.groupby_sum(u, ["m"], "m", "s")
    with pytest.raises(NotDistributive):
        rules.groupby_sum(u, ["e"], "m", "s", read_or(Tokens("t.m * t.m")))
    with pytest.raises(NotDistributive):
        rules.project(u, ["m"])
    assert rows(rules.project(u, ["k"])) == [("a",), ("b",)]


def test_groups_under_insertion_and_deletion(spark):
    g = Grouping(("k",), (("s", "sum", "m"), ("n", "count", "m"), ("a", "avg", "m"), ("lo", "min", "m"), ("hi", "max", "m")))
    frame = lambda r: spark.createDataFrame(r, "k string, m int")
    start = frame([("k1", 3), ("k1", 5), ("k2", 7)])
    grown = g.result(g.insert(g.state(start), frame([("k1", 2), ("k3", 1)])))
    assert rows(grown) == [("k1", 10, 3, 10 / 3, 2, 5), ("k2", 7, 1, 7.0, 7, 7), ("k3", 1, 1, 1.0, 1, 1)]
    state, dirty = g.delete(g.state(start), frame([("k1", 5), ("k2", 7)]), frame([("k1", 3)]))
    assert rows(g.result(state)) == [("k1", 3, 1, 3.0, 3, 3)] and rows(dirty) == [("k1",)]
    state, dirty = g.delete(g.state(frame([("k", 1), ("k", 2), ("k", 3)])), frame([("k", 2)]), frame([("k", 1), ("k", 3)]))
    assert rows(g.result(state)) == [("k", 4, 2, 2.0, 1, 3)] and rows(dirty) == []


def test_own_aggregate(spark):
    register_aggregate("sum_sq", lambda c: F.sum(c * c), lambda a, b: F.coalesce(a, F.lit(0)) + F.coalesce(b, F.lit(0)), lambda a, b: a - F.coalesce(b, F.lit(0)))
    g = Grouping(("k",), (("q", "sum_sq", "m"),))
    t = spark.createDataFrame([(1, 2), (1, 3)], "k int, m int")
    assert rows(g.result(g.insert(g.state(t), t))) == [(1, 26)]


def test_reassignment(spark):
    t = spark.createDataFrame([(1, "A"), (2, "B"), (3, "A")], "id int, c string")
    signed = re_set.reassign_delta(t, "c", F.lit("A"))
    assert rows(signed) == [(2, "A", 1), (2, "B", -1)]
    assert rows(re_set.apply_signed(t, signed)) == rows(re_set.reassign(t, "c", F.lit("A"))) == [(1, "A"), (2, "A"), (3, "A")]
