import numpy as np
import pytest
import xxhash

from loopsql.llm import simhash
from loopsql.llm.components import components


def slow_fingerprint(text):
    words = [w for w in "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").replace("\n", " ").replace("\t", " ").split(" ") if w]
    grams = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] if len(words) > 2 else [" ".join(words)] if words else []
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def classes(nodes, linked):
    parent = {n: n for n in nodes}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in linked:
        x, y = find(a), find(b)
        parent[max(x, y)] = min(x, y)
    return {n: find(n) for n in nodes}


def test_documents(docs, texts):
    got = simhash.near_duplicates(docs).collect()
    assert len(got) == len(texts)
    fps = {i: slow_fingerprint(t) for i, t in texts if i != 7}
    fps[7] = simhash.fingerprint(dict(texts)[7]) & (1 << 64) - 1
    want = classes(fps, [(a, b) for a in fps for b in fps if bin(fps[a] ^ fps[b]).count("1") <= 3])
    for r in got:
        assert r.fp & (1 << 64) - 1 == fps[r.doc_id] and r.component_id == want[r.doc_id]
    assert {want[i] for i in (1, 2, 12)} == {1} and {want[i] for i in (3, 4, 5)} == {3}


def test_spark_hash_is_the_same(spark):
    from pyspark.sql import functions as F

    text = "some words é"
    got = spark.range(1).select(F.xxhash64(F.lit(text)).alias("h")).first().h
    assert got & (1 << 64) - 1 == xxhash.xxh64_intdigest(text.encode(), 42)


@pytest.mark.parametrize("lanes", [2, 4])
def test_links_against_brute_force(spark, lanes):
    rng = np.random.default_rng(5)
    base = rng.integers(0, 1 << 62, 60, dtype=np.int64)
    fps = set(base.tolist())
    for v in base[:30]:  # chains of small steps, and a tight crowd
        for _ in range(6):
            for bit in rng.integers(0, 62, 2):
                v ^= np.int64(1) << bit
            fps.add(int(v))
    for _ in range(80):
        fps.add(int(base[0] ^ (np.int64(1) << rng.integers(0, 62)) ^ (np.int64(1) << rng.integers(0, 62))))
    reps = spark.createDataFrame([(f,) for f in fps], "fp long")
    old, simhash.BLOCK = simhash.BLOCK, 16
    try:
        got = [(r.a, r.b) for r in simhash.links(reps, 3, lanes).collect()]
    finally:
        simhash.BLOCK = old
    assert all(bin((a ^ b) & (1 << 64) - 1).count("1") <= 3 for a, b in got)
    ordered = sorted(fps)
    true = [(a, b) for i, a in enumerate(ordered) for b in ordered[i + 1 :] if bin((a ^ b) & (1 << 64) - 1).count("1") <= 3]
    assert classes(ordered, got) == classes(ordered, true)


def test_offsets_cover_the_ball():
    got = simhash.lane_offsets(4, 3)
    assert len(got) == len(set(got)) == (129 + 1) // 2 and all(sum(map(abs, o)) <= 3 for o in got)


def test_components_of_long_chains(spark):
    edges = [(i, i + 1) for i in range(100, 160)] + [(7, 3), (3, 7), (5, 5)]
    nodes = sorted({n for e in edges for n in e})
    ranks = spark.createDataFrame([(n, None if n == 7 else 1000 - n) for n in nodes], "node long, rank long")
    got = {r.node: r.root_rank for r in components(spark.createDataFrame(edges, "a long, b long"), ranks).collect()}
    assert got == {**{n: 1000 - 160 for n in range(100, 161)}, 3: 997, 7: 997}


def test_keep_one(docs, no_docs):
    got = simhash.keep_one(docs.select("doc_id", "text", "lang", "source", "n_chars"))
    assert sorted(r.doc_id for r in got.collect()) == [1, 3, 6, 7, 8, 9, 10, 11]
    assert simhash.keep_one(no_docs).count() == 0


def jaccard(a, b):
    return len(a & b) / max(1, len(a | b))


def edited(rng, words, share):
    out = list(words)
    for k in rng.choice(len(out), max(1, round(len(out) * share)), replace=False):
        out[k] = f"edit{rng.integers(1 << 30)}"
    return out


@pytest.mark.parametrize("picks", [8, 2])
def test_near_copies_against_brute_force(spark, monkeypatch, picks):
    """Edited copies at Jaccard indexes around the bound: every link and no other, recall over brute force; with few picks in many rounds."""
    monkeypatch.setattr(simhash, "PICKS", picks)
    rng = np.random.default_rng(11)
    texts = []
    for n in (6, 9, 14, 30, 60, 120, 250, 600):
        for _ in range(12):
            words = [f"w{x}" for x in rng.integers(0, 3000, n)]
            texts += [" ".join(w) for w in (words, words[: max(5, n - n // 8)], edited(rng, words, 0.02), edited(rng, words, 0.04), [*words, "one", "more"])]
    texts += ["same line of a junk page " * 40 + f"tail {i} of its own, number {i}" for i in range(3)] + ["", " ", "x", "X"]
    grams = [{" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if (w := t.lower().split()) else set() for t in texts]
    true = {(i, j) for i in range(len(texts)) for j in range(i + 1, len(texts)) if grams[i] == grams[j] or jaccard(grams[i], grams[j]) >= 0.8}
    want = classes(range(len(texts)), true)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    rows, roots = simhash.near_copies(docs)
    root = {r.node: r.root for r in roots.collect()}
    of = {r.doc_id: root.get(r.node, r.node) for r in rows.collect()}
    linked = sum(of[i] == of[j] for i, j in true)
    assert linked / len(true) >= 0.99, linked / len(true)
    assert all(want[i] == want[j] for i in of for j in of if of[i] == of[j])
    print("recall", linked, len(true))


def test_pipeline_stage_removes_edited_copies(spark):
    import corpus_pipeline

    words = [f"word{i}" for i in range(200)]
    texts = [words, [*words[:100], "changed", *words[101:]], [*words[:50], *words[51:]], words[:150], [f"other{i}" for i in range(200)]]
    rows = [(i, " ".join(t), "en", "s", len(t)) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    got = corpus_pipeline.keep_one_of_near_duplicates(spark, docs, "")
    assert sorted(r.doc_id for r in got.collect()) == [0, 3, 4]


@pytest.mark.parametrize("keep", [simhash.keep_one, simhash.keep_one_near])
def test_null_and_repeated_ids_keep_every_class(spark, keep):
    text = lambda k: " ".join(f"{k}word{i}" for i in range(30))
    rows = [(None, text("a")), (None, text("b")), (None, text("b")), (7, text("c")), (7, text("d")), (7, text("d")), (5, text("d")), (7, text("e")), (9, text("a"))]
    got = keep(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
    assert sorted((r.text, r.doc_id or 0) for r in got) == [(text("a"), 9), (text("b"), 0), (text("c"), 7), (text("d"), 5), (text("e"), 7)]


def test_large_class_of_near_texts_is_compared_in_blocks(spark, monkeypatch):
    """A class of texts alike by about 0.7 to 0.9, in blocks of 16 over several bands of sizes: the links of brute force, and far fewer rows than pairs."""
    monkeypatch.setattr(simhash, "PICKS", 1)
    rng = np.random.default_rng(5)
    base = [f"w{x}" for x in rng.integers(0, 3000, 300)]
    texts = []
    for k in range(300):
        cut = base[: 300 - 20 * (k % 5)]
        texts.append(" ".join(edited(rng, cut, (0.01, 0.02, 0.03, 0.035)[k % 4])))
    grams = [{" ".join(w[i : i + 5]) for i in range(len(w) - 4)} for t in texts for w in [t.split()]]
    true = {(i, j) for i in range(len(texts)) for j in range(i + 1, len(texts)) if jaccard(grams[i], grams[j]) >= 0.8}
    moved = []
    given = simhash.linked
    monkeypatch.setattr(simhash, "linked", lambda sets, least: moved.append(sets.selectExpr("sum(if(own = 0, 1, own + up + down))").first()[0]) or given(sets, least))
    rows, roots = simhash.near_copies(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3))
    root = {r.node: r.root for r in roots.collect()}
    got = {r.doc_id: root.get(r.node, r.node) for r in rows.collect()}
    want = classes(range(len(texts)), true)
    assert len({(got[i], want[i]) for i in got}) == len(set(got.values())) == len(set(want.values()))
    assert 300 < moved[0] < 300 * 299 / 2 / 4


def test_overlaps_and_forest():
    rng = np.random.default_rng(3)
    sets = [np.unique(rng.integers(0, 40_000, n)).astype("<u8") for n in (0, 1, 9_000, 20_000, 30_000, 35_000)]
    assert simhash.overlaps(sets, sets[1:]).tolist() == [[len(set(a.tolist()) & set(b.tolist())) for b in sets[1:]] for a in sets]
    i, j = rng.integers(0, 200, (2, 150))
    used = simhash.Forest(200).add(i[i != j], j[i != j])
    pairs = list(zip(i[i != j].tolist(), j[i != j].tolist(), strict=True))
    kept = [pairs[k] for k in used]
    assert classes(range(200), kept) == classes(range(200), pairs) and len(kept) == 200 - len(set(classes(range(200), pairs).values()))


def test_components_carry_few_edges_from_round_to_round(spark, monkeypatch):
    """A sorted chain, a star and random links, in rounds and in one task: the classes of brute force, from fewer than three rows of edges for each one given."""
    from loopsql.llm import components as module

    rng = np.random.default_rng(8)
    links = [(i, i + 1) for i in range(1500)] + [(5000, k) for k in range(4000, 4900)] + [(int(a), int(b)) for a, b in rng.integers(10_000, 12_000, (2500, 2))]
    want = classes({x for link in links if link[0] != link[1] for x in link}, links)
    edges = spark.createDataFrame(links, "a long, b long")
    ranks = spark.createDataFrame([(x, None if x > 11_000 else -x) for x in want], "node long, rank long")
    groups = {}
    for x, c in want.items():
        groups.setdefault(c, []).append(x)
    first = {c: min((float("inf") if x > 11_000 else -x, x) for x in xs) for c, xs in groups.items()}
    rows = []
    given = module.staged
    monkeypatch.setattr(module, "staged", lambda df, *a: rows.append((df.columns, (out := given(df, *a)).count())) or out)
    for alone in (0, module.ALONE):
        got = {r.node: (float("inf") if r.root_rank is None else r.root_rank, r.root) for r in module.components(edges, ranks, alone).collect()}
        assert got == {x: first[c] for x, c in want.items()}
    assert rows and sum(n for names, n in rows if names == ["a", "b"]) < 2 * len(links)


def test_links_do_not_grow_with_the_number_of_blocks(spark, monkeypatch):
    """One class of 600 sets, all alike: few links for each set, whether 38 blocks are compared or five."""
    monkeypatch.setattr(simhash, "BLOCK", 16)
    words = [((1 << 40) + k, 100, 5, 6, 7, 8) for k in range(600)]
    reps = spark.createDataFrame(words, "node long, n long, w0 long, w1 long, w2 long, w3 long")
    found = simhash.wide_links(reps, 0.8)
    assert found.count() < 5 * 600
    raw = np.arange(1, 101, dtype="<u8").tobytes()
    members = spark.createDataFrame([(k, 1, 100, 19) for k in range(600)], "node long, root long, n long, band int")
    sets = simhash.dealt(members).selectExpr("node", "root", "band", "block", "own", "up", "down")
    sets = sets.join(spark.createDataFrame([(1, raw)], "root long, shingles binary"), "root")
    ends = simhash.linked(sets, 0.8).collect()
    assert len(set(classes(range(600), [(r.a, r.b) for r in ends]).values())) == 1
    assert len(ends) < 2 * 600
