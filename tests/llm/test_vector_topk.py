import math

import numpy as np
from pyspark.sql import functions as F

from loopsql.llm import vector_topk as vt

SCHEMA = "vec_id long, embedding array<float>, rank int"


def brute(rows, k=5):
    ok = {i: [math.floor(256 * float(np.float32(x))) for x in v] for i, v in rows if v and all(x is not None and math.isfinite(x) for x in v)}
    out = set()
    for q, a in ok.items():
        if q % 50 == 0:
            found = sorted((-sum(x * y for x, y in zip(a, b)), i) for i, b in ok.items() if i != q and len(b) == len(a))[:k]
            out |= {(q, n, i, -s) for n, (s, i) in enumerate(found, 1)}
    return out


def test_against_brute_force(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in rng.normal(size=6).round(1)]) for i in range(400)]
    rows += [(1000, None), (1001, []), (1002, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (1003, [float("nan")] * 6), (1050, [0.0] * 6), (1051, [1.0, 2.0]), (1100, [1.0, 1.0]), (1101, [float("inf")] * 6)]
    df = spark.createDataFrame([(*r, 9) for r in rows], SCHEMA)
    old, vt.CANDIDATE_BLOCK, vt.QUERY_BLOCK = (vt.CANDIDATE_BLOCK, vt.QUERY_BLOCK), 64, 3
    try:
        got = {tuple(r) for r in vt.top_k(df, F.col("vec_id") % 50 == 0).collect()}
    finally:
        vt.CANDIDATE_BLOCK, vt.QUERY_BLOCK = old
    assert got == brute(rows)


def test_ties_and_few_candidates(spark):
    rows = [(0, [1.0, 0.0]), (3, [1.0, 0.5]), (2, [1.0, -0.5]), (1, [1.0, 0.0])]
    got = sorted((r.rank, r.vec_id) for r in vt.top_k(spark.createDataFrame([(*r, 0) for r in rows], SCHEMA), F.col("vec_id") % 50 == 0).collect())
    assert got == [(1, 1), (2, 2), (3, 3)]
    assert vt.top_k(spark.createDataFrame([], SCHEMA), F.col("vec_id") % 50 == 0).count() == 0


def test_reading_stops_early(monkeypatch):
    """Strides end when the bound falls below the kth score, and a block under a query's floor is not read."""
    rng = np.random.default_rng(4)
    vectors = rng.integers(-10, 10, (500, 3))
    vectors[7] = (1000, 1000, 1000)
    depths = []
    plain = vt.Lists.seen
    monkeypatch.setattr(vt.Lists, "seen", lambda self, depth: depths.append(depth) or plain(self, depth))
    ask = lambda floor: vt.search_block(np.array([-1]), np.array([[5, 4, 3]]), np.array([floor]), np.arange(500), vectors, 1)
    assert ask(vt.NO_FLOOR) == [(-1, 7, 12_000)] and depths == [8]
    assert ask(12_000) == [(-1, 7, 12_000)] and ask(12_001) == [] and depths == [8, 8]


def test_blocks_against_brute_force():
    """Numbers of any size, in the type that holds their products."""
    rng = np.random.default_rng(7)
    for most, kind in ((30, np.float32), (50_000, np.float64), (1 << 28, np.int64), (1 << 33, object)):
        vectors = rng.integers(-most, most, (300, 5))
        vectors[::9] = vectors[0]
        assert vt.number_kind(vectors, vectors) is kind
        ids = np.arange(300)
        got = vt.search_block(ids[::50], vectors[::50], np.full(6, vt.NO_FLOOR), ids, vectors, 7)
        exact = vectors.astype(object)
        for q in ids[::50]:
            want = sorted((-int(exact[q] @ exact[i]), int(i)) for i in ids if i != q)[:7]
            assert [(-s, i) for a, i, s in got if a == q] == want
