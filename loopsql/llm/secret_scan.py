"""Secret scan: fixed patterns and a sliding-window entropy test, in DataFrame expressions only.

Base kinds are found by pattern.  The entropy test looks at candidate strings: unbroken runs of
the characters that keys are written in, 24 or more of them.  A candidate's character class (hex,
or base64 and its url form) sets the window and the least entropy; the entropy of the window that slides
over the string is kept by incremental counts, one character in and one out, and a string with a
window at or above the bound is a span of kind ``entropy``.  An allow list keeps back strings
that only look random: words (letters of one case), paths and joined names of such or capitalised
words, ids in the dashed form, alphabets in order, manual keys, and what the caller adds.

Positions are code points, ends are exclusive.  Defined results: a null text is an empty one;
repeated rows stay; spans of one start are ordered by kind as listed; spans of several kinds may
overlap, and redaction replaces their union once; an empty table gives an empty result; extra
columns pass through and clashing names are replaced.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh, given

KINDS = ("assign", "access", "hex", "entropy")
# Fixed patterns.  Letter cases are spelled out: the (?i) flag of other engines also folds non-ASCII letters.
WORDS = ("password", "passwd", "secret", "token", "api_?key")
_CASED = "|".join("".join(f"[{c}{c.upper()}]" if c.isalpha() else c for c in w) for w in WORDS)
ASSIGN = rf"({_CASED})[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
ACCESS = r"AKIA[A-Z0-9]{12,}"  # a run too short after its first AKIA is too short after a later one
HEX = r"[0-9a-f]{32,}"  # the first such match in a run begins where the run does
LEAST_VALUE = 8
CANDIDATE = r"[A-Za-z0-9+/_=-]{24,}"
ALPHABET = "0123456789abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ+/_=-"
# (class, pattern, window, least entropy in bits)
CLASSES = (("hex", r"^[0-9a-fA-F]+$", 24, 3.0), ("base64", r"^[A-Za-z0-9+/_=-]+$", 24, 3.9))
_ORDERED = r"(?:abcdefghijkl|mnopqrstuvwxyz|0123456789)"  # parts of alphabets in order
_FREE = rf"(?:(?!{_ORDERED}).){{24}}"  # as many characters as a candidate has, none of which begins an alphabet
# Each is said of the whole run, without nested repetition, so long runs cost no backtracking.
ALLOWED = (
    r"^[A-Z]?[a-z]+$|^[A-Z]+$",  # words
    r"^[0-9=_+/-]+$",  # numbers and rules
    r"^(?!.*(?:[0-9]|[a-z][A-Z]|[A-Z]{2}[a-z]))",  # paths and joined words: each piece of one case or capitalised
    r"^[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}$",  # dashed ids
    rf"(?i)^(?=.*{_ORDERED})(?!.*{_ORDERED}{_FREE})(?!{_FREE})",  # alphabets in order, with no room for a key beside them
    r"^[A-Za-z0-9+/]{1,33}EXAMPLE(KEY)?$",  # keys from manuals, which end so
)


def spans_of(text: Column, pattern: str, kind: str) -> Column:
    """Array of (start, kind number, end, found) of the matches of a pattern, leftmost and not overlapping."""
    parts = F.arrays_zip(F.split(text, pattern, -1).alias("before"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("found"))
    none = F.expr("cast(array() as array<struct<start:int,kind:int,end:int,found:string>>)")
    start = F.struct(F.lit(0).alias("at"), none.alias("out"))

    def step(a: Column, part: Column) -> Column:
        before, found = part.getField("before"), part.getField("found")  # the piece after the last match has none
        lo = a["at"] + F.length(before)
        hi = lo + F.coalesce(F.length(found), F.lit(0))
        row = F.struct(lo.alias("start"), F.lit(KINDS.index(kind)).alias("kind"), hi.alias("end"), found.alias("found"))
        return F.struct(hi.alias("at"), F.when(found.isNull(), a["out"]).otherwise(F.concat(a["out"], F.array(row))).alias("out"))

    return F.when(F.regexp_like(text, F.lit(pattern)), F.aggregate(parts, start, step)["out"]).otherwise(none)


FIELD = 5  # bits of a count, so windows have at most 31 characters
PER_WORD = 12  # counts in a 64-bit number


def best_entropy(string: Column, window: int) -> Column:
    """Greatest Shannon entropy, in bits, of the windows of a string (of all of it, if it is shorter).

    The string becomes an array of character numbers once.  The state holds the counts of the
    window's characters, packed as fields of a few numbers, and the sum of c * log2(c); a step
    changes only the counts of the character that comes and the one that goes.
    """
    if window >= 1 << FIELD:
        raise ValueError(f"a window has fewer than {1 << FIELD} characters")
    n, words = len(ALPHABET), -(-len(ALPHABET) // PER_WORD)
    weight = F.array(*[F.lit(c * math.log2(c) if c else 0.0) for c in range(window + 2)])
    number = F.array(*[F.lit(ALPHABET.find(chr(c))) for c in range(128)])
    shift = F.array(*[F.lit(FIELD * (i % PER_WORD)) for i in range(n)])
    unit = F.array(*[F.array(*[F.lit(1 << FIELD * (i % PER_WORD) if i // PER_WORD == w else 0).cast("long") for w in range(words)]) for i in range(n)])
    zero = F.struct(F.array_repeat(F.lit(0).cast("long"), words).alias("counts"), F.lit(0.0).alias("sum"), F.lit(0.0).alias("best"))

    def count(counts: Column, i: Column) -> Column:
        return F.call_function("shiftright", F.get(counts, F.floor(i / PER_WORD).cast("int")), F.get(shift, i)).bitwiseAND(F.lit((1 << FIELD) - 1)).cast("int")

    def best_of(codes: Column) -> Column:
        size = F.least(F.size(codes), F.lit(window))

        def step(a: Column, i: Column) -> Column:
            def came(new: Column) -> Column:
                more = count(a["counts"], new)
                counts = F.zip_with(a["counts"], F.get(unit, new), lambda c, u: c + u)
                return went(counts, a["sum"] + F.get(weight, more + 1) - F.get(weight, more))

            def went(counts: Column, total: Column) -> Column:
                def out(s: Column) -> Column:
                    old = F.get(codes, i - window)
                    less = count(s["counts"], old)
                    return F.when(i < window, s).otherwise(
                        F.struct(
                            F.zip_with(s["counts"], F.get(unit, old), lambda c, u: c - u).alias("counts"),
                            (s["sum"] + F.get(weight, less - 1) - F.get(weight, less)).alias("sum"),
                        )
                    )

                return given(F.struct(counts.alias("counts"), total.alias("sum")), out)

            def kept(s: Column) -> Column:
                bits = F.log2(size.cast("double")) - s["sum"] / size
                return F.struct(s["counts"].alias("counts"), s["sum"].alias("sum"), F.when(i + 1 >= size, F.greatest(a["best"], bits)).otherwise(a["best"]).alias("best"))

            return given(given(F.get(codes, i), came), kept)

        return F.aggregate(F.sequence(F.lit(0), F.size(codes) - 1), zero, step)["best"]

    def codes_of(raw: Column) -> Column:  # bytes are reached by their place, characters only from the start
        return F.transform(F.sequence(F.lit(1), F.length(raw)), lambda i: F.get(number, F.ascii(F.substring(raw, i, F.lit(1)).cast("string"))))

    return given(given(string.cast("binary"), codes_of), best_of)


def high_entropy(string: Column, allowed: tuple[str, ...] = ALLOWED) -> Column:
    """Whether a candidate is as random as its character class asks, and not on the allow list."""
    verdict = F.lit(False)
    for _, pattern, window, least in reversed(CLASSES):
        verdict = F.when(F.regexp_like(string, F.lit(pattern)), best_entropy(string, window) >= least).otherwise(verdict)
    listed = F.lit(False)
    for pattern in allowed:
        listed = listed | F.regexp_like(string, F.lit(pattern))
    return F.when(listed, F.lit(False)).otherwise(verdict)


def scan(docs: DataFrame, text_col: str = "text", allowed: tuple[str, ...] = ALLOWED) -> DataFrame:
    """``docs`` with ``secret_spans``: an array of (start, kind, end, found), ordered."""
    keep = [F.col(f"`{c}`") for c in docs.columns if c != "secret_spans"]
    [body] = fresh(docs.columns, "__in")
    rows = docs.select(*keep, F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit("")).alias(body))
    text = F.col(body)
    loose = spans_of(text, ASSIGN, "assign")
    assign = F.filter(loose, lambda s: F.length(F.regexp_extract(s["found"], ASSIGN, 2)) >= LEAST_VALUE)
    entropy = F.filter(spans_of(text, CANDIDATE, "entropy"), lambda s: high_entropy(s["found"], allowed))
    every = F.array_sort(F.concat(assign, spans_of(text, ACCESS, "access"), spans_of(text, HEX, "hex"), entropy))
    return rows.select("*", every.alias("secret_spans")).drop(body)


def joined(spans: Column) -> Column:
    """kind:start:end of each span, comma-joined."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def redact(docs: DataFrame, text_col: str = "text", mask: str = "[SECRET]") -> DataFrame:
    """``docs`` with each union of overlapping spans replaced by the mask; texts without spans stay as they are."""
    rows = scan(docs, text_col)
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    start = F.struct(F.lit("").alias("out"), F.lit(0).alias("at"))

    def step(a: Column, s: Column) -> Column:
        between = F.substring(text, a["at"] + 1, s["start"] - a["at"])
        out = F.when(s["start"] >= a["at"], F.concat(a["out"], between, F.lit(mask))).otherwise(a["out"])
        return F.struct(out.alias("out"), F.greatest(a["at"], s["end"]).alias("at"))

    done = F.aggregate("secret_spans", start, step, lambda a: F.concat(a["out"], F.substring(text, a["at"] + 1, F.length(text))))
    clean = F.when(F.size("secret_spans") > 0, done).otherwise(F.col(text_col))
    return rows.select(*[clean.alias(c) if c == text_col else F.col(f"`{c}`") for c in docs.columns if c != "secret_spans"])
