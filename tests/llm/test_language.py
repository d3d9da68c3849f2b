import math
import random

import pytest
from pyspark.sql import functions as F

from loopsql.llm import common, language, subwords

FOLDER = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def model(spark):
    docs = spark.read.parquet(f"{FOLDER}/documents.parquet")
    return language.fit(docs.where("doc_id % 3 <> 1"), language.Settings(sample_docs=100))


def test_held_out_documents(spark, model):
    docs = spark.read.parquet(f"{FOLDER}/documents.parquet").where("doc_id % 3 = 1")
    got = language.identify(docs, model, F.col("text"), F.col("source"), keep=["doc_id", "lang", "text"]).toPandas()
    assert (got.detected == got.lang).mean() > 0.97 and got.accepted.mean() > 0.97


def test_evidence_adds_up(spark, model):
    rows = [
        (1, None, "a.example.de", None), (2, None, "b.example.org", "fr"), (3, "", "c.example.org", None), (4, None, None, None), (5, None, "a.example.de", "xx"),
    ]
    df = spark.createDataFrame([(*r, "clash", 1) for r in rows], "doc_id long, text string, host string, said string, detected string, __x int")
    got = {r.doc_id: r for r in language.identify(df, model, F.col("text"), F.col("host"), F.col("said")).collect()}
    assert got[1].detected == "de" and got[2].detected == "fr"
    assert got[4].detected == "und" and not got[4].accepted and got[3].confidence < got[2].confidence
    assert set(language.identify(df, model, F.col("text")).columns) == {*df.columns, "confidence", "accepted"}


def test_host_prior_decides_unclear_pages(spark, model):
    french = spark.read.parquet(f"{FOLDER}/documents.parquet").where("lang = 'fr'").limit(40).select("doc_id", "text")
    rows = french.withColumn("host", F.lit("fr-site.example.org")).unionByName(spark.createDataFrame([(10**6, None, "fr-site.example.org")], "doc_id long, text string, host string"))
    got = {r.doc_id: r for r in language.identify(rows, model, F.col("text"), F.col("host")).collect()}
    assert got[10**6].detected == "fr"


def test_markup(spark):
    html = ['<!DOCTYPE html><html lang="EN-us"><p>Hi &amp; bye</p><script>x</script>', "<html><body lang='fr'>", None, "<HTML class=a lang=de>"]
    df = spark.createDataFrame([(h,) for h in html], "html string")
    assert [r[0] for r in df.select(language.markup_language(F.col("html"))).collect()] == ["en", None, None, "de"]
    assert "Hi & bye" in df.select(language.page_text(F.col("html"))).first()[0] and "x" not in df.select(language.page_text(F.col("html"))).first()[0]


def test_edges(spark, docs, no_docs, texts):
    empty = language.fit(no_docs, language.Settings())
    assert empty.languages == ()
    got = language.identify(docs, empty, F.col("text"), F.col("source"), keep=["doc_id"]).collect()
    assert len(got) == len(texts) and {r.detected for r in got} == {"und"}
    model = language.fit(docs, language.Settings())
    assert model.languages == ("de", "en")
    assert language.identify(docs, model, F.col("text"), F.col("source")).count() == len(texts)
    assert language.identify(no_docs, model, F.col("text"), F.col("source")).count() == 0


def test_fusion_against_brute_force(spark):
    """Posteriors from the same evidence, with every sum made anew for each row without the row itself."""
    rng = random.Random(3)
    hosts = ["a.x.de", "b.x.de", "y.de", "z.org", "", "a.x.de", "localhost"]
    rows = [(i, rng.choice(hosts), [rng.uniform(-3, 3) for _ in range(3)]) for i in range(60)] + [(99, "lone.example.net", [2.0, 0.0, -1.0])]
    s = language.Settings(smoothing=4.0)
    seen = spark.createDataFrame(rows, "row long, host string, own array<double>")
    got = {r.row: list(r.post) for r in language.fused(seen, 3, s).collect()}

    def soft(logs):
        e = [math.exp(x) for x in logs]
        return [x / sum(e) for x in e]

    def keys(host):
        parts = host.split(".")
        return [host, ".".join(parts[-2:]), parts[-1], ""]

    post = {i: soft(own) for i, _, own in rows}
    for i, host, own in rows:
        prior = [1 / 3] * 3
        for level in (3, 2, 1, 0):
            mine = [j for j, h, _ in rows if j != i and (level == 3 or keys(h)[level] == keys(host)[level])]
            prior = [(sum(post[j][k] for j in mine) + 4 * prior[k]) / (len(mine) + 4) for k in range(3)]
        assert got[i] == pytest.approx(soft([a + math.log(b) for a, b in zip(own, prior, strict=True)]), abs=1e-9)
    small, hot = language.SMALL_HOSTS, common.HOT_ROWS
    language.SMALL_HOSTS, common.HOT_ROWS = 2, 5  # as if the hosts were too many to broadcast
    try:
        again = {r.row: list(r.post) for r in language.fused(seen, 3, s).collect()}
    finally:
        language.SMALL_HOSTS, common.HOT_ROWS = small, hot
    assert again.keys() == got.keys() and all(again[i] == pytest.approx(got[i]) for i in got)


def test_text_model_by_hand(spark):
    """Log likelihoods of counted features against sums of the model's table."""
    docs = spark.createDataFrame([(1, "aa bb aa", "x"), (2, "cc dd", "y"), (3, "aa cc", None)], "doc_id long, text string, lang string")
    s = language.Settings(buckets=1 << 10)
    model = language.fit(docs, s)
    assert model.languages == ("x", "y")
    for text, own in ((r.text, list(r["__text"])) for r in language.text_evidence(docs, model, s, "text", ["text"]).collect()):
        ids, counts = subwords.counted([text.encode()], 1 << 10, sizes=(3,))[0]
        want = model.table[:, ids] @ counts / counts.sum() * min(counts.sum(), s.evidence)
        assert own == pytest.approx(list(want), rel=1e-4)
    with pytest.raises(ValueError, match="more than 1 lang"):
        language.fit(docs, language.Settings(languages=1))
