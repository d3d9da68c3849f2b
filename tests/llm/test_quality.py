import numpy as np
from pyspark.sql import functions as F

from loopsql.llm import quality, subwords


def test_features_do_not_depend_on_neighbours():
    texts = ["some words here here", "", None, "ünder  ölä\tx", "a", "words " * 50]
    alone = [subwords.counted([(t or "").encode()], 1 << 12)[0] for t in texts]
    for _, _, part in subwords.chunks(texts):
        for (a, n), (b, m) in zip(subwords.counted(part, 1 << 12), alone):
            assert a.tolist() == b.tolist() and n.tolist() == m.tolist()
    table = np.random.default_rng(1).random((2, 1 << 12)).astype(np.float32)
    together, number = subwords.sums([(t or "").encode() for t in texts], table)
    for k, (ids, counts) in enumerate(alone):
        assert number[k] == counts.sum() and np.allclose(together[k], table[:, ids] @ counts)


def test_held_out(spark):
    """Trained on two thirds of the labels of the given documents, tested on the rest."""
    folder = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{folder}/documents.parquet"), spark.read.parquet(f"{folder}/labels.parquet")
    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3
    got = quality.classify(docs, labels, fold != 1).join(labels, "doc_id").where(fold == 1).select("score", "predicted", "quality").toPandas()
    good, bad = got[got.quality == 1].score.to_numpy(), got[got.quality == 0].score.to_numpy()
    auc = (good[:, None] > bad[None, :]).mean() + 0.5 * (good[:, None] == bad[None, :]).mean()
    assert auc > 0.95 and (got.predicted == got.quality).mean() > 0.9


def test_edges(spark, docs, no_docs, texts):
    labels = spark.createDataFrame([(1, 1, 9), (9, 0, 9), (10, None, 9), (11, 7, 9), (9, 0, 9)], "doc_id long, quality int, score int")
    got = quality.classify(docs, labels, F.lit(True)).collect()
    assert len(got) == len(texts) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got)
    assert len({r.score for r in got if r.doc_id in (1, 2)}) == 1 and len({r.score for r in got if r.doc_id in (3, 4, 5)}) == 1
    one_class = quality.classify(docs, labels.where("quality = 1"), F.lit(True)).collect()
    assert {r.score for r in one_class} == {0.5}
    assert quality.classify(no_docs, labels, F.lit(True)).count() == 0


def test_folded_scores_are_the_networks(spark):
    """The score of a text against averaged vectors, the output layer and the softmax."""
    rng = np.random.default_rng(3)
    texts = [f"good fine text number {i}" if i % 2 else f"junk !!! zzz {i} zzz" for i in range(60)]
    s = quality.Settings(buckets=1 << 12, epochs=2)
    samples = [(i % 2, *subwords.counted([t.encode()], s.buckets)[0]) for i, t in enumerate(texts)]
    vectors, outputs, bias = quality.fit_network(samples, s)
    assert vectors.shape == (s.buckets, s.dims) and outputs.shape == (2, s.dims) and rng is not None
    values, folded = quality.train(samples, s)
    df = spark.createDataFrame(list(enumerate([*texts, "", None])), "doc_id long, text string")
    got = {r.doc_id: r.score for r in quality.score(df, values, folded).collect()}
    for i, t in enumerate([*texts, "", ""]):
        ids, counts = subwords.counted([t.encode()], s.buckets)[0]
        hidden = (counts / max(1, counts.sum())) @ vectors[ids] if len(ids) else np.zeros(s.dims)
        z = outputs @ hidden + bias
        assert abs(got[i] - np.exp(z[1] - z.max()) / np.exp(z - z.max()).sum()) < 1e-4


def test_gradients(monkeypatch):
    """One step of the descent moves outputs and vectors along the negative gradient of the loss, as differences measure it."""
    s = quality.Settings(buckets=8, dims=3, epochs=1)
    ids, counts = np.array([1, 5]), np.array([2, 1])
    rng = np.random.default_rng(1)
    vectors, outputs, bias = rng.normal(size=(8, 3)), rng.normal(size=(2, 3)), rng.normal(size=2)

    def loss(v, o, b):
        z = o @ (counts / 3 @ v[ids]) + b
        return -np.log(np.exp(z[1]) / np.exp(z).sum())

    share, hidden, error = quality.forward(vectors, outputs, bias, 1, ids, counts)
    grads = quality.gradients(outputs, share, hidden, error)
    for name, g, place in (("vectors", grads[0], (ids[0], 2)), ("outputs", grads[1], (1, 0))):
        parts = {"vectors": vectors.copy(), "outputs": outputs.copy()}
        parts[name][place] += 1e-6
        slope = (loss(parts["vectors"], parts["outputs"], bias) - loss(vectors, outputs, bias)) / 1e-6
        assert abs(slope - (g[0, 2] if name == "vectors" else g[1, 0])) < 1e-4


def test_sample_is_bounded(spark):
    """Ids whose rows or texts do not fit are left out, the others are trained on."""
    docs = spark.createDataFrame([(i, f"text {i} " * 5) for i in range(40)] + [(100, "x" * 5000)] + [(101, "many rows")] * 300, "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in [*range(40), 100, 101]], "doc_id long, quality int")
    s = quality.Settings(sample_docs=100, sample_bytes=4000)
    rows = quality.training_rows(docs, labels, "quality", F.lit(True), s, "doc_id", "text")
    assert len(rows) == 40
