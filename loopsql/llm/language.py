"""Language identification by Bayesian fusion of evidence.

For each row the log likelihood of the text under every language (hashed words and character
n-grams, learned from a bounded sample of labelled rows) is added to what the declared markup
language says, what the address suffix says, and a prior of the row's host.  Host priors come
from one grouped aggregation of the rows' own posteriors and are smoothed level by level: the
corpus smooths the suffix, the suffix smooths the registered domain, the domain smooths the host.

The text's weight is bounded: n-grams overlap and are not independent, so the mean log likelihood
counts for ``evidence`` features at most.  A row's own posterior is taken out of every level of its
prior, so that what it says itself counts once.

Defined results: a null or empty text and missing declarations are no evidence, the prior decides
and the confidence stays low; a row whose best posterior is below ``least`` is ``und`` and not
accepted; ties go to the first language by name; repeated rows stay; without labelled rows there
are no languages and every row is ``und``; an empty table gives an empty result; extra columns
pass through and clashing names are replaced; more than ``languages`` labels raise an error.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from . import subwords
from .common import ascii_lower, cut, given, join_counted, low_hashes, staged


SMALL_HOSTS = 20_000  # rows of the prior table that may be broadcast
SLICE = 1024  # buckets that one task adds up
UNIT = float(1 << 40)  # weights are whole numbers of this share, so their sums do not depend on the order


@dataclass(frozen=True)
class Settings:
    buckets: int = 1 << 16
    sample_docs: int = 600  # of each language, for the text model
    evidence: float = 40.0  # features that a text counts for at most
    declared_right: float = 0.9  # how often a declared language is the true one
    suffix_right: float = 0.8
    smoothing: float = 8.0  # rows that the level above counts for
    least: float = 0.6  # posterior below which a row stays undecided
    languages: int = 64  # labels that one model may have


# Suffixes of countries with one main language.
SUFFIXES = {"de": "de", "at": "de", "fr": "fr", "es": "es", "mx": "es", "ar": "es", "uk": "en", "us": "en", "au": "en", "ie": "en", "nz": "en"}


@dataclass(frozen=True)
class TextModel:
    languages: tuple[str, ...]
    table: np.ndarray  # languages x buckets, log probabilities less their mean over languages


def fit(docs: DataFrame, s: Settings, lang_col: str = "lang", text_col: str = "text", id_col: str = "doc_id") -> TextModel:
    """Text model from ``sample_docs`` labelled rows of each language, those of smallest id hash."""
    known = docs.select(F.col(id_col).alias("i"), F.col(lang_col).cast("string").alias("lang")).where("lang is not null")
    counts = {r["lang"]: r["count"] for r in known.groupBy("lang").count().limit(s.languages + 1).collect()}
    if len(counts) > s.languages:
        raise ValueError(f"more than {s.languages} languages: the setting has to name how many there are")
    known = low_hashes(known.withColumn("h", F.xxhash64("i")), "lang", counts, s.sample_docs)
    first = known.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("h", "i"))).where(F.col("r") <= s.sample_docs).select("i", "lang")
    texts = docs.select(F.col(id_col).alias("i"), F.col(text_col).cast("string").alias("text")).join(F.broadcast(first), "i").select("i", "lang", "text")
    texts = texts.repartition(8, "i").select("lang", "text")  # only the sampled rows move
    buckets = s.buckets

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = batch.column(0).to_pylist()
            for lo, _, part in subwords.chunks(batch.column(1).to_pylist()):
                for k, (ids, counts) in enumerate(subwords.counted(part, buckets, sizes=(3,))):
                    row = total.setdefault(langs[lo + k], np.zeros(buckets, dtype=np.int64))
                    row[ids] += np.rint(counts / counts.sum() * UNIT).astype(np.int64)  # each document weighs the same, however long
        for lang, row in total.items():
            for lo in range(0, buckets, SLICE):
                ids = np.flatnonzero(row[lo : lo + SLICE])
                if len(ids):
                    yield pa.RecordBatch.from_pydict({"lang": [lang], "slice": [lo // SLICE], "ids": [ids], "weights": [row[lo + ids]]}, schema=sparse)

    def add(key: tuple, table: pa.Table) -> pa.Table:
        total = np.zeros(SLICE, dtype="<i8")
        for batch in table.to_batches():
            ids, weights = (batch.column(c).flatten().to_numpy() for c in ("ids", "weights"))
            np.add.at(total, ids, weights)
        return pa.table({"lang": pa.array([key[0].as_py()]), "slice": pa.array([key[1].as_py()], pa.int32()), "row": pa.array([total.tobytes()], pa.binary())})

    sparse = pa.schema([("lang", pa.string()), ("slice", pa.int32()), ("ids", pa.list_(pa.int64())), ("weights", pa.list_(pa.int64()))])
    parts = texts.mapInArrow(run, "lang string, slice int, ids array<long>, weights array<long>").groupBy("lang", "slice")
    sums: dict[str, np.ndarray] = {}
    # one row for each slice of a language's buckets, whatever the number of tasks
    for r in parts.applyInArrow(add, "lang string, slice int, row binary").collect():
        row = sums.setdefault(r["lang"], np.zeros(-(-buckets // SLICE) * SLICE))
        row[r["slice"] * SLICE :][:SLICE] = np.frombuffer(r["row"], "<i8") / UNIT
    languages = tuple(sorted(sums))
    if not languages:
        return TextModel((), np.zeros((0, buckets), dtype=np.float32))
    rows = np.array([sums[x][:buckets] for x in languages])
    rows = rows / np.maximum(rows.sum(axis=1, keepdims=True), 1e-9)
    logs = np.log(rows + 0.1 / buckets)
    return TextModel(languages, (logs - logs.mean(axis=0)).astype(np.float32))


def text_evidence(rows: DataFrame, model: TextModel, s: Settings, text_col: str, keep: list[str]) -> DataFrame:
    """``keep`` columns and ``__text``: an array of bounded log likelihoods, one for each language."""
    table, n = model.table, len(model.languages)
    most = s.evidence

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, part in subwords.chunks(batch.column(batch.num_columns - 1).to_pylist()):
                total, number = subwords.sums(part, table, sizes=(3,))
                log = total / np.maximum(number, 1)[:, None] * np.minimum(number, most)[:, None]
                column = pa.FixedSizeListArray.from_arrays(pa.array(log.ravel()), max(1, n)).cast(pa.list_(pa.float64())) if n else pa.array([[]] * (hi - lo), pa.list_(pa.float64()))
                cols = [c.slice(lo, hi - lo) for c in batch.columns[:-1]]
                yield pa.RecordBatch.from_arrays([*cols, column], names=[*keep, "__text"])

    picked = rows.select(*[F.col(f"`{c}`") for c in keep], F.col(text_col).cast("string").alias("__body"))
    schema = picked.select(*[F.col(f"`{c}`") for c in keep]).schema.add("__text", T.ArrayType(T.DoubleType()))
    return picked.mapInArrow(run, schema)


def spread(hit: Column, languages: tuple[str, ...], right: float) -> Column:
    """Log likelihoods of a declaration: ``right`` for the named language, the rest shared by the others."""
    n = len(languages)
    high, low = math.log(right), math.log((1 - right) / max(1, n - 1))
    known = hit.isin(*languages) if n else F.lit(False)
    return F.when(known, F.array(*[F.when(hit == x, high).otherwise(low) for x in languages])).otherwise(F.array(*[F.lit(0.0)] * n))


def softmax(logs: Column) -> Column:
    """Posterior of an array of log weights."""
    shifted = given(logs, lambda v: given(F.array_max(v), lambda top: F.transform(v, lambda x: F.exp(x - top))))
    return given(shifted, lambda v: given(F.aggregate(v, F.lit(0.0), lambda a, y: a + y), lambda total: F.transform(v, lambda x: x / total)))


def host_masses(rows: DataFrame, n: int) -> DataFrame:
    """(host, rows, m0, n0, .. m3, n3) from rows(host, __post): summed posteriors and rows of the host and of the levels above it.

    Level 0 is the host, 1 its registered domain, 2 the suffix, 3 the corpus; one grouped
    aggregation of the rows, and of its groups those above.
    """
    ps = [f"p{i}" for i in range(n)]

    def mass(frame: DataFrame, keys: list[str], level: int) -> DataFrame:
        out = frame.groupBy(*keys).agg(F.sum("rows").alias(f"n{level}"), *[F.sum(p).alias(p) for p in ps])
        return out.select(*keys, f"n{level}", F.array(*ps).alias(f"m{level}"))

    single = rows.select("host", F.lit(1.0).alias("rows"), *[F.get("__post", F.lit(i)).alias(p) for i, p in enumerate(ps)])
    hosts = cut(single.groupBy("host").agg(F.sum("rows").alias("rows"), *[F.sum(p).alias(p) for p in ps]))
    hosts = hosts.withColumn("domain", F.regexp_extract("host", r"([^.]*\.)?[^.]*$", 0)).withColumn("suffix", F.regexp_extract("host", r"[^.]*$", 0))
    own = hosts.select("host", "domain", "suffix", "rows", F.col("rows").alias("n0"), F.array(*ps).alias("m0"), F.lit(1).alias("all"))
    for level, keys in enumerate((["domain"], ["suffix"], ["all"]), 1):
        own = own.join(mass(hosts.withColumn("all", F.lit(1)), keys, level), keys)
    return cut(own.select("host", "rows", *[f"{x}{level}" for level in range(4) for x in "mn"]))


def prior_without(post: Column, n: int, smoothing: float) -> Column:
    """Prior of a row from its levels' masses, each without the row's own posterior; a level is pulled to the one above by ``smoothing`` rows."""
    prior = F.array(*[F.lit(1.0 / n)] * n)
    for level in (3, 2, 1, 0):
        rest = F.zip_with(F.col(f"m{level}"), post, lambda m, p: F.greatest(m - p, F.lit(0.0)))
        many = F.col(f"n{level}") - 1 + smoothing
        prior = F.zip_with(rest, prior, lambda m, up: (m + smoothing * up) / many)  # noqa: B023
    return prior


def fused(seen: DataFrame, n: int, s: Settings) -> DataFrame:
    """(row, post): posteriors of seen(row, host, own), ``own`` being the log likelihoods of a row's own evidence."""
    scored = seen.select("row", "host", "own", softmax(F.col("own")).alias("__post"))
    masses = host_masses(scored.select("host", "__post"), n)
    joined = join_counted(scored, masses, "host", "rows", SMALL_HOSTS)
    prior = F.transform(prior_without(F.col("__post"), n, s.smoothing), lambda p: F.ln(p))
    return joined.select("row", softmax(F.zip_with("own", prior, lambda a, b: a + b)).alias("post"))


def host_of(url: Column) -> Column:
    return ascii_lower(F.regexp_extract(url, r"://([^/?#]*)", 1))


def markup_language(html: Column) -> Column:
    """Declared language of a page: the first subtag of the root element's lang attribute."""
    return F.nullif(ascii_lower(F.regexp_extract(html, r"(?i)<html\b[^>]*?\blang\s*=\s*[\"']?([A-Za-z]+)", 1)), F.lit(""))


def page_text(html: Column) -> Column:
    """Text of a page without scripts, styles, comments, tags and common entities."""
    bare = F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->|<[^<>]*>", " ")
    for name, value in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&")):
        bare = F.replace(bare, F.lit(name), F.lit(value))
    return bare


def identify(
    rows: DataFrame, model: TextModel, text: Column, host: Column | None = None, declared: Column | None = None, settings: Settings | None = None, keep: list[str] | None = None,
) -> DataFrame:
    """``keep`` columns (all by default) with detected, confidence and accepted added."""
    s, n = settings or Settings(), len(model.languages)
    keep = [c for c in (rows.columns if keep is None else keep) if c not in ("detected", "confidence", "accepted")]
    null = F.lit(None).cast("string")
    host = F.coalesce((null if host is None else host).cast("string"), F.lit(""))
    given = F.struct(*[F.col(f"`{c}`") for c in keep]).alias("row")  # one column: no name of the caller can clash
    base = rows.select(given, host.alias("host"), (null if declared is None else declared.cast("string")).alias("declared"), text.alias("body"))
    seen = text_evidence(base, model, s, "body", ["row", "host", "declared"])
    if not n:
        return seen.select("row.*", F.lit("und").alias("detected"), F.lit(0.0).alias("confidence"), F.lit(False).alias("accepted"))
    suffix = F.create_map(*[F.lit(x) for kv in SUFFIXES.items() for x in kv])[F.regexp_extract("host", r"[^.]*$", 0)]
    add = lambda a, b: F.zip_with(a, b, lambda x, y: x + y)
    own = add(add(F.col("__text"), spread(F.col("declared"), model.languages, s.declared_right)), spread(suffix, model.languages, s.suffix_right))
    seen = staged(seen.select("row", "host", own.alias("own")), "language")  # scored once, used for the priors and the verdict
    fused_rows = fused(seen, n, s).withColumn("best", F.array_max("post"))
    names = F.array(*[F.lit(x) for x in model.languages])
    first = F.element_at(names, F.array_position("post", F.col("best")).cast("int"))
    ok = F.col("best") >= s.least
    return fused_rows.select("row.*", F.when(ok, first).otherwise("und").alias("detected"), F.col("best").alias("confidence"), ok.alias("accepted"))
