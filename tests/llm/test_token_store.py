import zlib

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st

from loopsql.llm import token_store
from loopsql.llm.common import new_path

PATH = token_store.tokenizer_path("word_bpe_49k.json")


def plain(text):
    return token_store.encoder(PATH).full.encode(text or "", add_special_tokens=False).ids


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(alphabet=st.one_of(st.sampled_from(" \n\tabcZ'.,!<|>endoftxt-éÉßİΣσT\u0308\u2003\x1c12"), st.characters(codec="utf-8")), max_size=40), max_size=5))
def test_chunked_encoding_is_the_tokenizers(texts):
    ids, starts = token_store.encoder(PATH).encode(pa.array(texts, pa.string()))
    assert [ids[a:b].tolist() for a, b in zip(starts, starts[1:])] == [plain(t) for t in texts]


def test_store_round_trip(spark, docs, texts):
    folder = new_path(spark, "test-store")
    got = token_store.stored_tokens(docs, folder).collect()
    at, want = 0, []
    for i, t in sorted(texts, key=lambda x: (x[0], x[1] or "")):
        ids = [*plain(t), 2]
        want.append((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    assert sorted((r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in got) == want
    assert token_store.document(spark, folder, 6) == [[*plain(dict(texts)[6]), 2]]
    assert len(token_store.document(spark, folder, 1)) == 2 and token_store.document(spark, folder, 99) == []


def test_empty_table(no_docs):
    assert token_store.stored_tokens(no_docs).count() == 0


def test_trained_dictionary_helps(spark):
    rows = [(i, f"the same opening words of every letter number {i} and the same closing words") for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    folder = new_path(spark, "test-dict")
    token_store.write_store(docs, folder)
    _, dictionary = token_store.read_dictionary(spark, folder)
    got = token_store.read_store(spark, folder).collect()
    assert dictionary and len(got) == 400
    assert sum(r.frame_bytes for r in got) < sum(2 * r.n_tokens for r in got)
