"""Media columns: lossless WebP files in a binary column, decoded to pixel arrays.

``store_texts`` keeps byte payloads as images, ``decode_images`` turns any lossless WebP column
into pixel arrays, ``write_pixels`` writes those, and ``stored_features`` does the whole round: pad, encode, write, read back, decode
to pixel arrays, and digest the arrays.

Defined results: a null text is an empty one (64 zero bytes); equal texts give equal files and
features; repeated rows stay; a payload of over 1 MiB is stored as several images, one after the
other, which decode to one array; a null or broken image decodes to nulls and an error text; an
empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import webp_lossless as webp
from .common import new_path, staged

UNIT = 64
STORED = "doc_id long, n_bytes long, payload_bytes long, media binary"
FEATURES = (
    "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, "
    "media_bytes long, media_sha256 string, feature string, width int, height int"
)


def text_image(text: str | None) -> tuple[int, int, bytes]:
    """(bytes of the text, bytes of the payload, file): the payload is the text with zeros up to a positive multiple of 64."""
    raw = (text or "").encode("utf-8", "replace")
    size = max(UNIT, -(-len(raw) // UNIT) * UNIT)
    return len(raw), size, webp.encode_payload(raw.ljust(size, b"\0"))


def store_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 128):
                part = batch.slice(lo, 128)
                rows = [text_image(t) for t in part.column(1).to_pylist()]
                cols = [part.column(0), *(pa.array([r[i] for r in rows], k) for i, k in enumerate((pa.int64(), pa.int64(), pa.binary())))]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_bytes", "payload_bytes", "media"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, STORED)


def feature(pixels: np.ndarray) -> str:
    """Size, channel means and a 64-bit average hash (of sums of runs of pixels), all in whole numbers."""
    flat = pixels.ravel()
    green = (flat >> 8 & 255).astype(np.int64)
    sums = [int((flat >> k & 255).sum(dtype=np.int64)) for k in (24, 16)] + [int(green.sum()), int((flat & 255).sum(dtype=np.int64))]
    means = ",".join(str(s // len(flat)) for s in sums)
    runs = np.add.reduceat(green, np.arange(64) * len(flat) // 64) if len(flat) >= 64 else np.resize(green, 64)
    mark = int(np.packbits(runs * 64 > runs.sum()).view(">u8")[0])
    return f"{pixels.shape[1]}x{pixels.shape[0]};argb={means};hash={mark:016x}"


def decode_images(images: DataFrame, id_col: str, media_col: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, width, height, pixels, error) and the columns to ``keep``: pixels are 32-bit ARGB numbers (with a sign) row by row."""
    kept = images.select(F.col(id_col).cast("long").alias("id"), F.col(media_col).cast("binary").alias("media"), *keep)
    schema = kept.drop("media").schema
    for name, kind in (("width", T.IntegerType()), ("height", T.IntegerType()), ("pixels", T.ArrayType(T.IntegerType())), ("error", T.StringType())):
        schema = schema.add(name, kind)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 64):
                part = batch.slice(lo, 64)
                rows, arrays = [], []
                for value in part.column(1):
                    file, error, image = value.as_py(), None, None
                    try:
                        image = None if file is None else webp.decode_all(file)
                    except (ValueError, IndexError) as e:
                        error = f"{type(e).__name__}: {e}"
                    rows.append((image.shape[1], image.shape[0], error) if image is not None else (None, None, error))
                    arrays.append(None if image is None else image.ravel())
                ends = np.cumsum([0] + [0 if a is None else len(a) for a in arrays])
                flat = np.concatenate([np.zeros(0, dtype=np.uint32), *(a for a in arrays if a is not None)]).view(np.int32)
                pixels = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat), mask=pa.array([a is None for a in arrays]))
                cols = [part.column(0), *part.columns[2:], pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int32()), pixels, pa.array([r[2] for r in rows], pa.string())]
                yield pa.RecordBatch.from_arrays(cols, names=schema.fieldNames())

    return kept.mapInArrow(run, schema)


def write_pixels(images: DataFrame, folder: str, id_col: str = "id", media_col: str = "media") -> DataFrame:
    """Pixel arrays of a column of files, written as Parquet and read back."""
    return staged(decode_images(images, id_col, media_col), "pixels", folder)


def stored_features(docs: DataFrame, folder: str | None = None, **columns) -> DataFrame:
    """One row of digests for each row of ``docs``, computed from the pixel arrays of the files read back."""
    media = staged(store_texts(docs, **columns), "media", folder or new_path(docs.sparkSession, "media"))
    sized = media.select("*", F.octet_length("media").cast("long").alias("media_bytes"), F.sha2("media", 256).alias("media_sha256"))
    decoded = decode_images(sized, "doc_id", "media", ("n_bytes", "payload_bytes", "media_bytes", "media_sha256"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            given = {n: c for n, c in zip(batch.schema.names, batch.columns, strict=True)}
            out: list[tuple] = []
            for width, height, size, pixels in zip(given["width"].to_pylist(), given["height"].to_pylist(), given["payload_bytes"].to_pylist(), given["pixels"], strict=True):
                image = pixels.values.to_numpy().view(np.uint32).reshape(height, width)
                payload = webp.payload_of(image)[:size]
                out.append((hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-UNIT:]), feature(image)))
            sha, tail, mark = (pa.array([r[i] for r in out], k) for i, k in enumerate((pa.string(), pa.int64(), pa.string())))
            cols = [given["id"], given["n_bytes"], given["payload_bytes"], sha, tail, given["media_bytes"], given["media_sha256"], mark, given["width"], given["height"]]
            yield pa.RecordBatch.from_arrays(cols, names=[x.split()[0] for x in FEATURES.split(", ")])

    return decoded.mapInArrow(run, FEATURES)
