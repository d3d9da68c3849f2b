import itertools
from collections import Counter, defaultdict

from hypothesis import given, settings
from hypothesis import strategies as st

from pyspark.sql import functions as F

from loopsql.llm import packing, token_store


def padding(histogram, ends):
    return sum(n * (min(e for e in ends if e >= x) - x) for x, n in histogram.items())


@settings(max_examples=80, deadline=None)
@given(st.dictionaries(st.integers(1, 40), st.integers(1, 30), min_size=1, max_size=7), st.integers(1, 5))
def test_boundaries_are_optimal(histogram, k):
    lengths = sorted(histogram)
    best = min(padding(histogram, c) for n in range(1, min(k, len(lengths)) + 1) for c in itertools.combinations(lengths, n) if c[-1] == lengths[-1])
    ends, cost = packing.best_boundaries(histogram, k)
    assert cost == best == padding(histogram, ends) and len(ends) <= k


def test_batches(spark, docs, texts):
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(token_store.tokenizer_path("word_bpe_49k.json"))
    got = packing.pack(docs, buckets=3, budget=64).collect()
    lengths = Counter((i, len(whole.encode(t or "", add_special_tokens=False).ids) + 1) for i, t in texts)
    assert Counter((r.doc_id, r.length) for r in got) == lengths
    batches = defaultdict(list)
    for r in got:
        batches[r.batch_id].append(r)
    for rows in batches.values():
        assert len({r.bucket_length for r in rows}) == 1 and sorted(r.place for r in rows) == list(range(len(rows)))
        assert len(rows) == 1 or len(rows) * rows[0].bucket_length <= 64
    ends, _ = packing.best_boundaries(Counter(n for _, n in lengths.elements() if n <= 64), 3)
    assert {r.bucket_length for r in got} == {*ends, max(n for _, n in lengths)} and max(n for _, n in lengths) > 60_000


def test_only_the_last_batch_of_a_bucket_is_not_full(spark):
    """Also where most rows have one id or none."""
    docs = spark.range(1000).selectExpr("if(id < 500, 7, if(id < 800, null, id)) as doc_id", "1 + id % 9 as n")
    old, packing.PART_ROWS = packing.PART_ROWS, 60
    try:
        got = packing.pack(docs, length=F.col("n"), buckets=3, budget=40).collect()
    finally:
        packing.PART_ROWS = old
    assert Counter((r.doc_id, r.length) for r in got) == Counter((r.doc_id, r.n) for r in docs.collect())
    sizes = defaultdict(Counter)
    for r in got:
        sizes[r.bucket_length][r.batch_id] += 1
    for end, each in sizes.items():
        assert sum(n < 40 // end for n in each.values()) <= 1


def test_empty(no_docs):
    assert packing.pack(no_docs).count() == 0
