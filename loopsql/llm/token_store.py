"""Token-id store: one zstandard frame per document, all on a shared trained dictionary.

Layout of a store: a Parquet table of blocks.  A block holds the concatenated frames of
consecutive documents in ascending id order, with the index needed to open one short document
alone: least and greatest id, ids, byte offsets, token counts and the running position of its first token in the shard,
and the SHA-256 of the dictionary.  The dictionary lies beside it in a one-row table; a reader
refuses blocks that name another one.  Blocks are written by Spark's own committer, so a lost
executor costs a task and not the store.

The dictionary is trained on a bounded, documented sample (``sample_docs`` documents of smallest
id hash, the first ``sample_ids`` ids of each); every document is encoded whole.

Defined results: a null text is empty and has the end id only; rows that repeat an id are all
kept, ordered among each other by a hash of the text; an empty table makes an empty store; a null id sorts first.
"""

from __future__ import annotations

import hashlib
import os
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import new_path

BLOCK_BYTES = 1 << 20
BLOCK_DOCS = 4096
BLOCK_SCHEMA = (
    "shard int, block int, low long, high long, dict_hash string, width int, first_token long, doc_ids array<long>, "
    "offsets array<long>, counts array<long>, payload binary"
)
# Letters below U+0250 (all of them stay as they are in composed form), but the dotted capital I, whose small form is two
# characters; and the ASCII marks, but the apostrophe, which starts contractions.
LETTERS, MARKS = "[A-Za-zÀ-ÖØ-öø-įı-ɏ]", "[!-&(-/:-@\\[-`{-~]"
PLAIN, BOTH = f"^{LETTERS}*{MARKS}*$", f"^({LETTERS}+)({MARKS}+)$"


def tokenizer_path(name: str) -> str:
    from loopsql import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    """Encodes texts with a word-end BPE file of the tokenizers library, each distinct chunk of a batch once.

    White space always separates words of such a tokenizer and is dropped, so the ids of a text are
    the ids of its blank-separated chunks in a row.  Plain chunks (letters with closing marks) go
    to the same vocabulary in long joined runs without the library's regular expressions, and are
    cut at word-end ids; every other chunk is encoded by the unchanged tokenizer.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer, pre_tokenizers

        self.full = Tokenizer.from_file(path)
        vocab = self.full.get_vocab(with_added_tokens=False)
        self.ends = np.zeros(max(vocab.values()) + 1, dtype=bool)
        self.ends[[i for t, i in vocab.items() if t.endswith("</w>")]] = True
        self.plain = Tokenizer.from_file(path)
        self.plain.normalizer = None
        self.plain.pre_tokenizer = pre_tokenizers.Sequence(
            [pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)]
        )
        self.width = 2 if self.full.get_vocab_size() <= 1 << 16 else 4
        probe = ["a b", "The  quick\nbrown fox's 12 don't, (stop) ...", " x\ty ", "ÉLAN na\u00efve it's 3.5", "word1 Word2! \u4e2d\u6587 \u00a0 end"]
        for text in probe:
            if self.encode(pa.array([text]))[0].tolist() != self.full.encode(text, add_special_tokens=False).ids:
                raise ValueError("words of this tokenizer reach over blanks: texts cannot be encoded chunk by chunk")

    def chunk_ids(self, chunks: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the chunks in a row, and the start of each (one more entry at the end)."""
        some = pc.and_(pc.match_substring_regex(chunks, PLAIN), pc.not_equal(chunks, "")).to_numpy(zero_copy_only=False)
        spots = np.flatnonzero(some)
        lengths = np.zeros(len(chunks), dtype=np.int64)
        ids = np.zeros(0, dtype=np.int32)
        if len(spots):
            plain = chunks.take(pa.array(spots))
            parted = pc.utf8_lower(pc.replace_substring_regex(plain, BOTH, r"\1 \2"))
            counts = 1 + pc.match_substring_regex(plain, BOTH).to_numpy(zero_copy_only=False)
            words = parted.to_pylist()
            runs = [" ".join(words[i : i + 512]) for i in range(0, len(words), 512)]
            ids = np.concatenate([np.array(e.ids, dtype=np.int32) for e in self.plain.encode_batch_fast(runs, add_special_tokens=False)])
            ends = np.flatnonzero(self.ends[ids])
            if len(ends) != counts.sum():
                raise ValueError("the vocabulary does not close each word with one word-end id")
            lengths[spots] = np.diff(ends[np.cumsum(counts) - 1] + 1, prepend=0)
        other = np.flatnonzero(~some)
        rest = [e.ids for e in self.full.encode_batch_fast(chunks.take(pa.array(other)).to_pylist(), add_special_tokens=False)] if len(other) else []
        lengths[other] = [len(x) for x in rest]
        starts = np.concatenate([[0], np.cumsum(lengths)])
        out = np.empty(starts[-1], dtype=np.int32)
        mask = np.repeat(some, lengths)
        out[mask] = ids
        if rest:
            out[~mask] = np.concatenate([np.array(x, dtype=np.int32) for x in rest])
        return out, starts

    def lengths(self, texts: pa.Array) -> np.ndarray:
        """Number of ids of each text."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        lists = pc.split_pattern(pc.replace_substring(texts, "\n", " "), " ")
        bounds = lists.offsets.to_numpy()
        coded = lists.values.slice(bounds[0], bounds[-1] - bounds[0]).dictionary_encode()
        starts = self.chunk_ids(coded.dictionary)[1]
        total = np.concatenate([[0], np.cumsum(np.diff(starts)[coded.indices.to_numpy()])])
        return np.diff(total[bounds - bounds[0]])

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row, and the start of each text's ids."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        lists = pc.split_pattern(pc.replace_substring(texts, "\n", " "), " ")
        bounds = lists.offsets.to_numpy()
        coded = lists.values.slice(bounds[0], bounds[-1] - bounds[0]).dictionary_encode()
        del lists, texts
        ids, starts = self.chunk_ids(coded.dictionary)
        codes = coded.indices.to_numpy()
        lengths = np.diff(starts).astype(np.int32)[codes]
        ends = np.cumsum(lengths, dtype=np.int64)
        total = int(ends[-1]) if len(ends) else 0
        where = np.repeat((starts[:-1][codes] - (ends - lengths)).astype(np.int32), lengths)
        where += np.arange(total, dtype=np.int32)
        return ids[where], np.concatenate([[0], ends])[bounds - bounds[0]]


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
    return Encoder(path)


def slices(texts: pa.Array, most: int) -> Iterator[tuple[int, pa.Array]]:
    """(first row, texts) of runs of about ``most`` bytes."""
    sizes = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False))
    lo = 0
    while lo < len(texts):
        hi = max(lo + 1, int(np.searchsorted(sizes, (sizes[lo - 1] if lo else 0) + most, "right")))
        yield lo, texts.slice(lo, hi - lo)
        lo = hi


def token_lengths(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str = "word_bpe_49k.json") -> DataFrame:
    """(doc_id, length): ids of every whole text, with the end id."""
    path = tokenizer_path(tokenizer)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in batches:
            for lo, part in slices(batch.column(1), 1 << 22):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, len(part)), pa.array(enc.lengths(part) + 1, pa.int64())], names=["doc_id", "length"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, length long")


def encoded_batches(batch: pa.RecordBatch, path: str, end_id: int, text_col: int, most: int = 1 << 22) -> Iterator[tuple[int, np.ndarray, int]]:
    """(row, ids with the end id, width) of each row; texts are taken about ``most`` bytes at a time."""
    enc = encoder(path)
    kind = f"<u{enc.width}"
    for lo, part in slices(batch.column(text_col), most):
        ids, starts = enc.encode(part)
        for i in range(len(part)):
            yield lo + i, np.append(ids[starts[i] : starts[i + 1]], end_id).astype(kind), enc.width


def train_dictionary(docs: DataFrame, id_col: str, text_col: str, path: str, end_id: int, sample_docs: int, sample_ids: int, dict_bytes: int) -> bytes:
    """A zstandard dictionary from a bounded sample; empty if the sample is too small to train on."""
    import zstandard

    chosen = docs.select(F.col(id_col).alias("i"), F.col(text_col).alias("text")).where("text is not null")
    keys = chosen.select("i").orderBy(F.xxhash64("i"), "i").limit(sample_docs)
    few = chosen.join(F.broadcast(keys.distinct()), "i", "left_semi").select("text", F.xxhash64("i").alias("k"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            heads = [ids[:sample_ids].tobytes() for _, ids, _ in encoded_batches(batch, path, end_id, 0)]
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(heads, pa.binary())], names=["k", "ids"])

    heads = few.mapInArrow(run, "k long, ids binary").orderBy("k", "ids").limit(2 * sample_docs)  # more rows than ids only where ids repeat
    samples = sorted(bytes(r["ids"]) for r in heads.collect())
    try:
        return zstandard.train_dictionary(dict_bytes, samples, level=3).as_bytes()
    except zstandard.ZstdError:
        return b""


def write_store(
    docs: DataFrame, folder: str, id_col: str = "doc_id", text_col: str = "text", tokenizer: str = "word_bpe_49k.json", end_id: int = 2,
    sample_docs: int = 1500, sample_ids: int = 4096, dict_bytes: int = 65_536,
) -> None:
    """Encode every document and write the store into ``folder`` (blocks and dictionary)."""
    import zstandard

    spark = docs.sparkSession
    path = tokenizer_path(tokenizer)
    trained = train_dictionary(docs, id_col, text_col, path, end_id, sample_docs, sample_ids, dict_bytes)
    mark = hashlib.sha256(trained).hexdigest()
    spark.createDataFrame([(mark, bytearray(trained))], "dict_hash string, dictionary binary").coalesce(1).write.parquet(f"{folder}/dictionary")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        shard, block, token = TaskContext.get().partitionId(), 0, 0
        press = zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(trained) if trained else None, write_checksum=False)
        ids_of, offsets, counts, frames, size, width = [], [0], [], [], 0, 2

        def close() -> pa.RecordBatch:
            known = [i for i in ids_of if i is not None]
            row = [[shard], [block], [min(known, default=None)], [max(known, default=None)], [mark], [width], [token - sum(counts)], [list(ids_of)], [list(offsets)], [list(counts)], [b"".join(frames)]]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.string(), pa.int32(), pa.int64(), *[pa.list_(pa.int64())] * 3, pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(row, kinds, strict=True)], names=[x.split()[0] for x in BLOCK_SCHEMA.split(", ")])

        for batch in batches:
            keys = batch.column(0).to_pylist()
            for i, ids, width in encoded_batches(batch, path, end_id, 1):
                frames.append(frame := press.compress(ids.tobytes()))
                size += len(frame)
                ids_of.append(keys[i])
                offsets.append(size)
                counts.append(len(ids))
                token += len(ids)
                if size >= BLOCK_BYTES or len(counts) >= BLOCK_DOCS:
                    yield close()
                    ids_of, offsets, counts, frames, size, block = [], [0], [], [], 0, block + 1
        if counts:
            yield close()

    ordered = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    # rows of one id are told apart by a hash of the text, and equal rows by their place, so that no id has to lie in one part
    ordered = ordered.withColumn("h", F.xxhash64("text")).withColumn("s", F.pmod(F.monotonically_increasing_id(), F.lit(64)))
    ordered = ordered.repartitionByRange("doc_id", "h", "s").sortWithinPartitions("doc_id", "h", "text").drop("h", "s")
    ordered.mapInArrow(run, BLOCK_SCHEMA).write.option("compression", "none").parquet(f"{folder}/blocks")


def read_dictionary(spark: SparkSession, folder: str) -> tuple[str, bytes]:
    row = spark.read.parquet(f"{folder}/dictionary").first()
    return row["dict_hash"], bytes(row["dictionary"])


def decode_frame(frame: bytes, dictionary: bytes, width: int) -> np.ndarray:
    import zstandard

    rule = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
    return np.frombuffer(zstandard.ZstdDecompressor(dict_data=rule).decompress(frame), dtype=f"<u{width}")


def document(spark: SparkSession, folder: str, doc_id: int) -> list[list[int]]:
    """The ids of one document (of each row with this id): only blocks whose ids reach around it are read, and of those only its frames."""
    mark, dictionary = read_dictionary(spark, folder)
    at = F.explode(F.filter(F.sequence(F.lit(1), F.size("doc_ids")), lambda i: F.element_at("doc_ids", i) == doc_id))
    rows = spark.read.parquet(f"{folder}/blocks").where((F.col("low") <= doc_id) & (F.col("high") >= doc_id)).where(F.array_contains("doc_ids", doc_id)).select("*", at.alias("i"))
    lo, hi = F.element_at("offsets", F.col("i")), F.element_at("offsets", F.col("i") + 1)
    cut = rows.select("dict_hash", "width", F.substring("payload", (lo + 1).cast("int"), (hi - lo).cast("int")).alias("frame"))
    got = []
    for row in cut.collect():
        if row["dict_hash"] != mark:
            raise ValueError("the block was written with another dictionary")
        got.append(decode_frame(bytes(row["frame"]), dictionary, row["width"]).tolist())
    return got


def read_store(spark: SparkSession, folder: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32, frame_bytes) of every document, from the files."""
    import zstandard

    mark, dictionary = read_dictionary(spark, folder)
    blocks = spark.read.schema(BLOCK_SCHEMA).parquet(f"{folder}/blocks")
    totals = blocks.groupBy("shard").agg(F.sum(F.aggregate("counts", F.lit(0).cast("long"), lambda a, x: a + x)).alias("n")).collect()
    base, at = [], 0  # one entry for each written shard, not for each document
    for row in sorted(totals):
        base.append((row["shard"], at))
        at += row["n"]
    bases = spark.createDataFrame(base, "shard int, base long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        opener = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)
        for batch in batches:
            for row in batch.to_pylist():
                if row["dict_hash"] != mark:
                    raise ValueError("the block was written with another dictionary")
                payload, offsets, counts = memoryview(row["payload"]), row["offsets"], np.array(row["counts"], dtype=np.int64)
                sums = []
                for lo, hi, n in zip(offsets, offsets[1:], row["counts"], strict=False):
                    ids = np.frombuffer(opener.decompress(payload[lo:hi]), dtype=f"<u{row['width']}")
                    if len(ids) != n:
                        raise ValueError("a frame does not hold the ids its index names")
                    sums.append(zlib.crc32(ids.astype("<u4").tobytes()))
                start = row["base"] + row["first_token"] + np.cumsum(counts) - counts
                cols = [pa.array(row["doc_ids"], pa.int64()), pa.array(start), pa.array(counts), pa.array(sums, pa.int64()), pa.array(np.diff(offsets))]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "start", "n_tokens", "ids_crc32", "frame_bytes"])

    return blocks.join(F.broadcast(bases), "shard").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long, frame_bytes long")


def stored_tokens(docs: DataFrame, folder: str | None = None, **options) -> DataFrame:
    """Write a store of ``docs`` and return what :func:`read_store` reads back from it."""
    folder = folder or new_path(docs.sparkSession, "token-store")
    write_store(docs, folder, **options)
    return read_store(docs.sparkSession, folder)
