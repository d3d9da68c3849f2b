"""Loops over few centers: what is done on the driver, and clustering on deltas in blocks."""

import numpy as np
import pyarrow as pa
import pytest

from loopsql.algebra.lower import Lowering
from loopsql.apps.kmeans import TEXT, kmeans
from loopsql.execution import convergence
from loopsql.functions.vectors import distances, embeddings, two_nearest
from loopsql.incremental import nearest_delta
from loopsql.incremental.filters import ThresholdFilter
from loopsql.lang.parser import parse_program
from loopsql.sources.readers import table


@pytest.mark.parametrize(("level", "store"), [("view", "memory"), ("default", "dfs")])
def test_few_centers_are_tested_without_a_job(spark, data, monkeypatch, level, store):
    """Counts are those of the joined versions, which are made once: for the first centers, which are a table."""
    points, real, calls = embeddings(table(spark, data, "embeddings")), convergence.unconverged, []
    monkeypatch.setattr(convergence, "unconverged", lambda *a: calls.append(1) or real(*a))
    out = kmeans(points, 6, 1e-3, level=level, store=store, iterations=4)
    assert len(calls) == 1
    with monkeypatch.context() as m:
        m.setattr(convergence, "failing_here", lambda *a: None)
        plain = kmeans(points, 6, 1e-3, level=level, store=store, iterations=4)
    assert len(calls) == 5
    assert [h.unconverged for h in out.history] == [h.unconverged for h in plain.history]
    assert sorted(out.df.collect()) == sorted(plain.df.collect())


def test_rows_at_hand_are_counted_as_by_the_join(spark):
    """Centers that come or go, or whose distance is not a number, are not converged; null keys and short vectors are left to the join."""
    p = parse_program(TEXT.format(eps=0.5, most=5))
    (until,) = p.until
    schema = "hub long, pos array<double>"
    nan = float("nan")
    new = [(1, [0.0, 0.0]), (2, [1.0, 1.0]), (3, [nan, 0.0]), (5, [9.0, 9.0])]
    old = [(2, [1.0, 1.5]), (1, [0.3, 0.3]), (3, [0.0, 0.0]), (4, [2.0, 2.0])]
    lower = Lowering({}, 2)

    def both(a, b):
        a, b = (spark.createDataFrame(x, schema) for x in (a, b))
        return convergence.failing_here(a.toArrow(), b.toArrow(), ("hub",), [until], lower), convergence.unconverged(a, b, ("hub",), [until.condition], lower)[0]

    here, joined = both(new, old)
    assert here == joined == [4]
    for bad in ((None, [0.0, 0.0]), (6, [0.0]), (7, None), (8, [None, 1.0]), (1, [0.0, 0.0])):
        assert both([*new, bad], old)[0] is None
    assert convergence.failing_here(None, pa.table({"hub": [1]}), ("hub",), [until], lower) is None


def by_hand(rows, first, rounds, psi=None):
    """Centers and (failing, changed, farther) of each round; rows without a whole vector have no center."""
    told, place, found, out = dict(first), dict(first), {}, []
    for _ in range(rounds):
        near = {i: min((float(np.sqrt(sum((x - y) ** 2 for x, y in zip(v, told[c], strict=True)))), c) for c in told) for i, v in rows.items()}
        own = {i: float(np.sqrt(sum((x - y) ** 2 for x, y in zip(rows[i], told[c], strict=True)))) if c in told else np.inf for i, (_, c) in found.items()}
        farther = sum(own[i] > d for i, (d, _) in found.items())
        changed = sum(i not in found or found[i][1] != near[i][1] for i in rows)
        found = near
        now = {c: np.mean([rows[i] for i in rows if near[i][1] == c], axis=0) for c in sorted({c for _, c in near.values()})}
        far = {c: float(np.linalg.norm(now[c] - np.array(place[c]))) for c in now}
        out.append((sum(x >= 0.01 for x in far.values()) + len(set(place) - set(now)), changed, farther))
        told = {c: (now[c] if psi is None or far[c] / psi >= 1 - 1e-9 else told[c]) for c in now}
        place = now
    return place, found, out


@pytest.mark.parametrize(("sums", "psi"), [(None, None), (1, None), (None, 0.3), (1 << 12, None)])
def test_blocks_follow_all_centers(spark, monkeypatch, sums, psi):
    """Bounds, restarts and each way of adding up change nothing: many rows tie, one center goes at once, some rows are no vectors."""
    rng = np.random.default_rng(3)
    rows = {i: [float(x) for x in np.append(rng.integers(0, 6, 2), rng.normal(0, 1, 1))] for i in range(1, 241)}
    first = {c: rows[c] for c in range(1, 10)} | {10: [500.0, 0.0, 0.0], 11: rows[1]}
    points = spark.createDataFrame([*rows.items(), (900, None), (901, [1.0]), (902, [1.0, None, 2.0])], "id long, pos array<double>").repartition(3)
    start = spark.createDataFrame(list(first.items()), "id long, pos array<double>")
    monkeypatch.setattr(nearest_delta, "BLOCK_BYTES", 8 * 7 * 30)
    if sums:
        monkeypatch.setattr(nearest_delta, "SUMS_BYTES", sums)
    out = kmeans(points, eps=0.01, init=start, level="view+inc", iterations=9, filter=ThresholdFilter(psi) if psi else None)
    place, found, history = by_hand(rows, first, 9, psi)
    assert [(h.unconverged, h.delta_rows, h.fallback_keys) for h in out.history] == history
    assert {r.id: list(r.pos) for r in out.df.collect()} == {c: pytest.approx(list(v), abs=1e-9) for c, v in place.items()}
    got = {r.id: (r.dist, r.cid) for r in out.assignments.collect()}
    assert [got.pop(i) for i in (900, 901, 902)] == [(None, None)] * 3
    assert {i: c for i, (_, c) in got.items()} == {i: c for i, (_, c) in found.items()}
    assert all(got[i][0] == pytest.approx(found[i][0], abs=1e-9) for i in rows)


def test_bounds_spare_comparisons(monkeypatch):
    """A second distance is never too large, and rows inside their bound are not searched again."""
    rng = np.random.default_rng(5)
    pos, places = rng.normal(0, 10, (3000, 4)), rng.normal(0, 10, (20, 4))
    places[7] = places[3]  # a tie
    near, far, rest = two_nearest(pos, places)
    every = np.stack([distances(pos, np.broadcast_to(c, pos.shape)) for c in places], axis=1)
    assert (near == every.argmin(axis=1)).all() and (far == every.min(axis=1)).all()
    every[np.arange(len(pos)), near] = np.inf
    assert (rest <= every.min(axis=1)).all() and np.median(every.min(axis=1) - rest) < 1e-6
    moves = np.full(20, 1e-4)
    seen = []
    monkeypatch.setattr(nearest_delta, "two_nearest", lambda a, b: seen.append(len(a)) or two_nearest(a, b))
    told = nearest_delta.Told(places + [1e-4, 0, 0, 0], np.ones(20, dtype=bool), moves)
    code, dist, _, _ = nearest_delta.follow(pos, near.astype(np.int32), far, rest, told)
    again = two_nearest(pos, told.places)
    assert (code == again[0]).all() and (dist == again[1]).all() and seen[0] < 1000
