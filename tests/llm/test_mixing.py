import hashlib
import math
from collections import Counter

import pytest

from loopsql.llm import mixing


def count(rate, seed, key):
    parts = max(1, math.ceil(rate / 32))
    total = 0
    for i in range(1, parts + 1):
        u = (int(hashlib.md5(f"{seed}|{key}|{i}".encode()).hexdigest()[:13], 16) + 0.5) / (1 << 52)
        mean, k = rate / parts, 0
        p = whole = math.exp(-mean)
        while u > whole and k < 120:
            k += 1
            p *= mean / k
            whole += p
        total += k
    return total if rate > 0 else 0


def test_counts_against_brute_force(spark, docs, texts):
    weights = {"src0": 0.0, "src1": 3.0, "src2": 1.0, None: 200.0}
    got = mixing.mix(docs, weights=weights, total=400).collect()
    of = {r.doc_id: r.source for r in docs.collect()}
    sizes = Counter(r.source for r in docs.collect())
    copies, seen = Counter(), Counter(r.doc_id for r in got)
    for i, _ in texts:
        rate = weights[of[i]] * 400 / sum(weights.values()) / sizes[of[i]]
        copies[i] += count(rate, 17, i)
    assert seen == +copies and {r.source for r in got} == {"src1", "src2", None} & {of[i] for i in seen}
    keys = [r.shuffle_key for r in got]
    assert keys == sorted(keys) and "rank" in got[0].asDict() and got[0].copy in range(1, 400)


def test_mean_is_the_rate(spark):
    docs = spark.range(6000).selectExpr("id as doc_id", "if(id % 3 = 0, 'a', if(id % 3 = 1, 'b', 'c')) as source")
    got = Counter(r.source for r in mixing.mix(docs, weights={"a": 1.0, "b": 2.5, "c": 100.0}, total=207_000).select("source").collect())
    assert got["a"] == pytest.approx(2000, rel=0.1) and got["b"] == pytest.approx(5000, rel=0.1) and got["c"] == pytest.approx(200_000, rel=0.02)


def test_edges(no_docs, docs):
    assert mixing.mix(no_docs).count() == 0
    assert set(mixing.mix(docs).columns) == {*docs.columns, "rate", "copies", "copy", "shuffle_key"}
    with pytest.raises(ValueError):
        mixing.rates(docs, weights={"a": -1.0})
    assert mixing.mix(docs, weights={}).count() == 0
