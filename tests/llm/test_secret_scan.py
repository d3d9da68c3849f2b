import math
import random
import re
import time
from collections import Counter

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from loopsql.llm import secret_scan as ss

ASSIGN = re.compile(
    "(" + "|".join("".join(f"[{c}{c.upper()}]" if c.isalpha() else c for c in w) for w in ("password", "passwd", "secret", "token", "api_?key"))
    + r""")["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
)


def base(text):
    spans = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    spans += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 16]
    spans += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 32]
    return sorted(spans)


def entropy(s, w):
    best = 0.0
    for i in range(max(1, len(s) - w + 1)):
        part = s[i : i + w]
        best = max(best, -sum(n / len(part) * math.log2(n / len(part)) for n in Counter(part).values()))
    return best


def randoms(text):
    out = []
    for m in re.finditer(r"[A-Za-z0-9+/_=-]{24,}", text):
        s = m[0]
        if any(re.search(p, s) for p in ss.ALLOWED):
            continue
        for _, pattern, window, least in ss.CLASSES:
            if re.match(pattern, s):
                if entropy(s, window) >= least:
                    out.append((m.start(), 3, m.end()))
                break
    return out


PIECES = st.sampled_from([
    "token", "Secret", "API_KEY", "apikey", "passwd", "=", ": ", ' = "', "'", "abcdefgh", "x1", "AKIA", "AKIAABCDEFGHIJKL", "deadbeef" * 5, "0123456789abcdef", " ", "\n", "é", "🙂", "A" * 30,
    "q7Zx93LmPq0sVt58RyUw2NbK", "thequickbrownfoxjumpsoverthelazydog", "ſecret", "a1b2c3d4-e5f6-7890-abcd-ef1234567890",
])


@pytest.fixture(scope="module")
def scanned(spark):
    def run(texts):
        df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
        rows = ss.scan(df).select("doc_id", F.transform("secret_spans", lambda s: F.struct(s["start"], s["kind"], s["end"])).alias("s")).collect()
        return {r.doc_id: [tuple(x) for x in r.s] for r in rows}

    return run


@settings(max_examples=6, deadline=None)
@given(st.lists(st.lists(PIECES, max_size=12).map("".join), min_size=20, max_size=40))
def test_against_brute_force(scanned, texts):
    got = scanned(texts)
    for i, t in enumerate(texts):
        assert got[i] == sorted([*base(t), *randoms(t)]), t


def test_given_documents(spark, scanned, data):
    texts = [r.text for r in spark.read.parquet(f"{data}/documents.parquet").select("text").collect()]
    got = scanned(texts)
    assert all([s for s in got[i] if s[1] < 3] == base(t) for i, t in enumerate(texts))


def test_redaction(spark, docs, no_docs):
    got = {r.doc_id: r for r in ss.redact(docs).collect()}
    assert got[10].text == "[SECRET] and [SECRET]" or got[10].text == '[SECRET]" and [SECRET]'
    assert got[1].text == "The quick brown fox jumps over the lazy dog and runs home." and got[3].text is None and got[4].text == ""
    assert ss.redact(docs).columns == docs.columns and ss.redact(no_docs).count() == 0 and ss.redact(docs).count() == docs.count()


def test_allow_list(scanned):
    quiet = ["thequickbrownfoxjumpsoverthelazydog" * 2, "usr/share/doc/python/examples/readme", "a1b2c3d4-e5f6-7890-abcd-ef1234567890", "=" * 80, "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijkl0123"]
    assert all(not s for s in scanned(quiet).values())
    assert scanned(["key q7Zx93LmPq0sVt58RyUw2NbK here"])[0] == [(4, 3, 28)]


def test_native(docs):
    from loopsql.plans.inspect import exchanges, uses_python

    assert not uses_python(ss.scan(docs.coalesce(1)))
    del exchanges


def test_keys_that_the_allow_list_must_not_hide(scanned):
    """Spans written down by hand, apart from the allow list."""
    letters, mixed = "qLZxTMmPqRsVtKFRyUwHNbKd", "q7Zx93LmPq0sVt58RyUw2NbK"
    loud = [letters, letters * 3, f"data/example/{mixed}", f"data/example/{letters}", f"EXAMPLE_{mixed}", f"{mixed}/example", f"0123456789abcdef/{mixed}", "qLZxTMmPqRsV/tKFRyUwHNbKd"]
    got = scanned([f"see {s} there" for s in loud])
    for i, s in enumerate(loud):
        assert got[i] == [(4, 3, 4 + len(s))], s
    quiet = [
        "0123456789abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", "Usr/Share/DOC/python/example/Readme_file", "usr/share/" * 20_000,
        "wJalrXUtnFEMI/K7MDENG/bPxRfiCYEXAMPLEKEY",
    ]
    assert all(not s for s in scanned(quiet).values())


def test_entropy_of_windows(spark):
    """Counts of windows of all lengths against counting anew, and one unbroken run of a million characters."""
    rng = random.Random(5)
    strings = ["".join(rng.choice(ss.ALPHABET[: rng.choice((2, 16, 68))]) for _ in range(n)) for n in (24, 25, 26, 31, 60, 300, 3000)]
    strings += ["a" * 40, "ab" * 20, strings[0] * 3, ss.ALPHABET]
    df = spark.createDataFrame([(s,) for s in strings], "s string")
    for r in df.select("s", ss.best_entropy(F.col("s"), 24).alias("e"), ss.best_entropy(F.col("s"), 7).alias("f")).collect():
        assert r.e == pytest.approx(entropy(r.s, 24), abs=1e-9) and r.f == pytest.approx(entropy(r.s, 7), abs=1e-9)
    quiet, loud = "ab12" * 250_000, "ab12" * 250_000 + strings[5]
    frame = spark.createDataFrame([(0, f"x {quiet} y"), (1, f"x {loud} y")], "doc_id long, text string")
    began = time.time()
    rows = ss.scan(frame).select("doc_id", F.transform("secret_spans", lambda s: F.struct(s["start"], s["kind"], s["end"])).alias("s")).collect()
    got = {r.doc_id: [tuple(x) for x in r.s] for r in rows}
    want = entropy(strings[5], 24) >= 3.9
    assert got[0] == [(2, 2, 2 + len(quiet))] and ((2, 3, 2 + len(loud)) in got[1]) == want
    assert time.time() - began < 120
