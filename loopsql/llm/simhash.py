"""SimHash near duplicates: tiled exact comparison of 64-bit fingerprints.

Distinct fingerprints are put in tiles by their population counts: the bits are seen as a few
lanes, and the vector of lane counts is the tile's key.  The sum of the count differences of two
keys is never more than the Hamming distance of their members, so tile pairs whose counts differ
by more than the radius are skipped without loss; all other tile pairs are compared in full by
numpy exclusive-or and bit counts.  Tiles of many members are split into blocks, and a block pair
returns a spanning forest of its links, never all pairs of a group of copies.

Defined results: a null text is an empty one and has fingerprint zero, linked like any other;
repeated rows come back as often as they came; copies share a fingerprint and are linked by it;
a null id takes part but is never the smallest id; an empty table gives an empty result.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, delete, fresh, new_path, staged
from .components import Forest, components, thinned

BITS = 64
BLOCK = 2048  # members of a block: a pair of blocks is at most 2048 x 2048 comparisons
STRIPE = 256  # rows of a block compared at once, which bounds memory
SLICE = 1 << 16  # shingles hashed at once


def fingerprint(text: str | None, width: int = 3) -> int:
    """Majority vote of the bits of XXH64 (seed 42) over all word shingles, repeats included."""
    import xxhash

    words = (text or "").encode("utf-8", "replace").lower().split()  # bytes: ASCII case and white space only
    if not words:
        return 0
    if len(words) < width:
        shingles: Iterator[bytes] = iter([b" ".join(words)])
        total = 1
    else:
        shingles = map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))
        total = len(words) - width + 1
    votes = np.zeros(BITS, dtype=np.int64)
    digest = xxhash.xxh64_intdigest
    while len(part := np.fromiter((digest(s, 42) for s in itertools.islice(shingles, SLICE)), dtype="<u8")):
        votes += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(votes * 2 > total, bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """(doc_id, key, fp) for every row, ``key`` a hash of the text; texts never leave the task that reads them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = [fingerprint(t, width) for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(fps, pa.int64())], names=["doc_id", "key", "fp"])

    text = F.col(text_col).cast("string")
    ids = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("key"), text.alias("text"))
    return ids.mapInArrow(run, "doc_id long, key long, fp long")


def lane_offsets(lanes: int, radius: int) -> list[tuple[int, ...]]:
    """Differences of lane counts within the radius, one of each opposite pair, zero included."""
    found: list[tuple[int, ...]] = []

    def grow(head: tuple[int, ...], left: int) -> None:
        if len(head) == lanes:
            if head >= (0,) * lanes:
                found.append(head)
            return
        for d in range(-left, left + 1):
            grow((*head, d), left - abs(d))

    grow((), radius)
    return found


def compare_blocks(a: np.ndarray, b: np.ndarray, same: bool, radius: int) -> list[tuple[int, int]]:
    """Spanning forest of the links between two blocks (within one block if ``same``)."""
    links: list[tuple[int, int]] = []
    nodes = a if same else np.concatenate([a, b])
    shift = 0 if same else len(a)
    label = None
    for lo in range(0, len(a), STRIPE):
        near = np.bitwise_count(a[lo : lo + STRIPE, None] ^ b[None, :]) <= radius
        if same:
            near &= np.arange(len(b))[None, :] > np.arange(lo, lo + near.shape[0])[:, None]
        for i in np.flatnonzero(near.any(axis=1)):
            if label is None:
                label = np.arange(len(nodes))
            mine = label[lo + i]
            hits = shift + np.flatnonzero(near[i])
            others, first = np.unique(label[hits], return_index=True)
            if len(new := others[others != mine]):
                links += [(int(nodes[lo + i]), int(nodes[hits[k]])) for o, k in zip(others, first, strict=True) if o != mine]
                label[np.isin(label, new)] = mine
    return links


def links(reps: DataFrame, radius: int = 3, lanes: int = 4) -> DataFrame:
    """reps(fp), distinct -> (a, b): links that connect all fingerprints within the radius."""
    step, top = BITS // lanes, BITS // lanes
    counts = [F.bit_count(F.shiftrightunsigned("fp", step * i).bitwiseAND(F.lit((1 << step) - 1))) for i in range(lanes)]
    keyed = reps.select("fp", *[c.cast("int").alias(f"c{i}") for i, c in enumerate(counts)])
    key = [f"c{i}" for i in range(lanes)]
    sizes = keyed.groupBy(*key).agg(F.ceil(F.count("*") / F.lit(BLOCK)).cast("int").alias("blocks"))
    if (top + 1) ** lanes <= 100_000:  # proven bound on the number of tiles
        sizes = F.broadcast(sizes)
    else:
        sizes = cut(sizes)
    tiles = cut(
        keyed.join(sizes, key)
        .withColumn("block", F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int"))
        .groupBy(*key, "block")
        .agg(F.collect_list("fp").alias("members"))
    )
    steps = F.array(*[F.array(*[F.lit(d) for d in off]) for off in lane_offsets(lanes, radius)])
    left = tiles.select(*key, F.col("block").alias("block_a"), F.col("members").alias("a"), F.explode(steps).alias("off"))
    for i in range(lanes):
        left = left.withColumn(f"c{i}", F.col(f"c{i}") + F.col("off")[i])
    inside = [F.col(k).between(0, top) for k in key]
    for ok in inside:
        left = left.where(ok)
    own = F.forall("off", lambda d: d == 0)
    left = left.select(*key, "block_a", "a", own.alias("own"))
    right = tiles.select(*key, F.col("block").alias("block_b"), F.col("members").alias("b"))
    pairs = left.join(right, key).where(~F.col("own") | (F.col("block_a") <= F.col("block_b")))
    pairs = pairs.select((F.col("own") & (F.col("block_a") == F.col("block_b"))).alias("same"), "a", "b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            same = batch.column(0).to_pylist()
            flat = []
            for c in (1, 2):
                col = batch.column(c)
                off = col.offsets.to_numpy()
                flat.append((off, np.asarray(col.values.to_numpy(zero_copy_only=False)).astype(np.int64).view(np.uint64)))
            out: list[tuple[int, int]] = []
            for i, s in enumerate(same):
                (oa, va), (ob, vb) = flat
                out += compare_blocks(va[oa[i] : oa[i + 1]], vb[ob[i] : ob[i + 1]], s, radius)
            ends = np.array(out, dtype=np.uint64).reshape(-1, 2).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(ends[:, 0]), pa.array(ends[:, 1])], names=["a", "b"])

    return pairs.mapInArrow(run, "a long, b long")


def classified(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, radius: int = 3, lanes: int = 4) -> DataFrame:
    """(doc_id, key, fp, component_id, root) for every row; ``root`` names the class also where its ids are null or repeated."""
    spark = docs.sparkSession
    fps = staged(fingerprints(docs, id_col, text_col, width), "simhash-fps")
    scratch = new_path(spark, "simhash-reps")
    reps = staged(fps.groupBy("fp").agg(F.min("doc_id").alias("rank")), "reps", scratch)
    found = cut(links(reps.select("fp"), radius, lanes))
    roots = components(found, reps.select(F.col("fp").alias("node"), "rank"))
    merged = reps.join(roots.withColumnRenamed("node", "fp"), "fp", "left")
    classes = cut(merged.select("fp", F.coalesce("root_rank", "rank").alias("component_id"), F.coalesce("root", "fp").alias("root")))
    delete(spark, scratch)
    return fps.join(classes, "fp").select("doc_id", "key", "fp", "component_id", "root")


def near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """(doc_id, fp, component_id) for every row of ``docs``: one class per set of linked fingerprints."""
    return classified(docs, **options).select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """``docs`` with one row of each class: the one with the smallest id, then of the smallest text hash.

    Null ids come last, so a class keeps a row also where all its ids are null; other texts under
    one id stand for themselves.
    """
    return keep_first(docs, classified(docs, id_col, text_col, **options), id_col, text_col)


WORDS = 4  # of 64 bits in a wide fingerprint
WORD_RADIUS = 24  # of the first word, a cheap first test
WIDE_RADIUS = (72, 64)  # of all words: for sets below ``FEW`` shingles, whose votes are often ties, and for the others
FEW = 32
PICKS = 8  # exact tests are matrix products of so many times 16 sets
WHOLE = 8  # such matrices in a side of a block
SHINGLES = 1 << 20  # of all sets of a block, 8 MiB
HELD = 1 << 20  # links that a task keeps to thin them out, 16 MiB
SMALL = 1_000_000  # rows of two numbers that may be broadcast
BAND = 1.26  # sets of Jaccard index >= 0.8 differ in size by at most 1.25, so they are in one band or in neighbouring ones


def shingle_set(text: str | None, width: int = 5) -> np.ndarray:
    """Sorted XXH64 values (seed 42) of the different word shingles; all words are one shingle if they are fewer."""
    import xxhash

    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return np.zeros(0, dtype="<u8")
    shingles = [b" ".join(words)] if len(words) < width else map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(s, 42) for s in shingles), dtype="<u8"))


def wide_fingerprint(shingles: np.ndarray) -> np.ndarray:
    """Majority vote over a set, in ``WORDS`` words; the further words vote with remixed hashes."""
    votes = np.zeros(BITS * WORDS, dtype=np.int64)
    for lo in range(0, len(shingles), SLICE):
        mixed = np.empty((len(shingles[lo : lo + SLICE]), WORDS), dtype="<u8")
        mixed[:, 0] = shingles[lo : lo + SLICE]
        for k in range(1, WORDS):
            z = mixed[:, k - 1] + np.uint64(0x9E3779B97F4A7C15)
            z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            mixed[:, k] = z ^ (z >> np.uint64(31))
        votes += np.unpackbits(mixed.view(np.uint8), axis=1, bitorder="little").sum(axis=0, dtype=np.int32)
    return np.packbits(votes * 2 > len(shingles), bitorder="little").view("<i8")


def sketches(docs: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """(doc_id, key, node, n, w0..) for every row: ``node`` names the shingle set, ``key`` the text."""
    names = ["node", "n", *[f"w{k}" for k in range(WORDS)]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for whole in batches:
            for lo in range(0, whole.num_rows, 1024):
                batch = whole.slice(lo, 1024)
                sets = [shingle_set(t, width) for t in batch.column(2).to_pylist()]
                wide = np.array([wide_fingerprint(s) for s in sets], dtype=np.int64).reshape(-1, WORDS)
                node = np.array([xxhash.xxh3_64_intdigest(s.tobytes()) for s in sets], dtype=np.uint64).view(np.int64)
                cols = [pa.array(node), pa.array([len(s) for s in sets], pa.int64()), *[pa.array(wide[:, k]) for k in range(WORDS)]]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *cols], names=["doc_id", "key", *names])

    text = F.col(text_col).cast("string")
    given = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("key"), text.alias("text"))
    return given.mapInArrow(run, f"doc_id long, key long, node long, n long, {', '.join(f'w{k} long' for k in range(WORDS))}")


def bands(least: float, n: str = "n"):
    """The band of a set size; sets of a Jaccard index of at least ``least`` are in one band or in neighbouring ones."""
    return F.floor(F.ln(F.col(n).cast("double")) / F.ln(F.lit(max(BAND, 1.008 / least)).cast("double"))).cast("int")


def wide_links(reps: DataFrame, least: float) -> DataFrame:
    """reps(node, n, w0..), distinct -> (a, b): links that connect all sets of like sizes and near wide fingerprints.

    Tiles are bands of set sizes, which lose no pair.  A pair of blocks gives a spanning forest of its pairs, and a task thins
    out those of all its pairs of blocks to one, so a band returns a few links for each node, however many blocks it has.
    """
    keyed = reps.where("n > 0").withColumn("band", bands(least))
    sizes = keyed.groupBy("band").agg(F.ceil(F.count("*") / F.lit(BLOCK)).cast("int").alias("blocks"))
    member = F.struct("node", "n", *[f"w{k}" for k in range(WORDS)])
    tiles = cut(
        keyed.join(F.broadcast(sizes), "band")  # a band for each power of the width: a few dozen rows
        .withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
        .groupBy("band", "block").agg(F.collect_list(member).alias("members"))
    )
    salts = 4
    tasks = max(reps.sparkSession.sparkContext.defaultParallelism * 4, 64)
    grid = F.explode(F.array(*[F.struct(F.lit(d).alias("step"), F.lit(s).alias("salt")) for d in (0, 1) for s in range(salts)]))
    left = tiles.select("band", F.col("block").alias("block_a"), F.col("members").alias("a"), grid.alias("g"))
    left = left.select((F.col("band") + F.col("g.step")).alias("band"), F.col("g.salt").alias("salt"), F.col("g.step").alias("step"), "block_a", "a")
    right = tiles.select("band", F.pmod("block", F.lit(salts)).alias("salt"), F.col("block").alias("block_b"), F.col("members").alias("b"))
    pairs = left.repartition(tasks, "band", "salt").join(right.repartition(tasks, "band", "salt").hint("shuffle_hash"), ["band", "salt"])
    pairs = pairs.where((F.col("step") == 1) | (F.col("block_a") <= F.col("block_b")))
    pairs = pairs.select(((F.col("step") == 0) & (F.col("block_a") == F.col("block_b"))).alias("same"), "a", "b")
    share = Fraction(str(least))

    def members(value: pa.ListScalar) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        node, n, *words = (f.to_numpy(zero_copy_only=False) for f in value.values.flatten())
        return node, n, np.array(words).view(np.uint64)

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for batch in batches:
            for r in range(batch.num_rows):
                same = batch.column(0)[r].as_py()
                (na, sa, wa), (nb, sb, wb) = members(batch.column(1)[r]), members(batch.column(2)[r])
                shift = 0 if same else len(na)
                forest = Forest(shift + len(nb))
                for lo in range(0, len(na), STRIPE):
                    near = np.bitwise_count(wa[0, lo : lo + STRIPE, None] ^ wb[0][None, :]) <= WORD_RADIUS
                    i, j = np.nonzero(near)
                    i += lo
                    ok = i < j if same else np.ones(len(i), dtype=bool)
                    ok &= forest.root[i] != forest.root[j + shift]
                    ok &= np.minimum(sa[i], sb[j]) * share.denominator >= np.maximum(sa[i], sb[j]) * share.numerator
                    i, j = i[ok], j[ok]
                    far = sum(np.bitwise_count(w[i] ^ v[j]).astype(np.int32) for w, v in zip(wa, wb, strict=True))
                    close = far <= np.where(np.minimum(sa[i], sb[j]) < FEW, *WIDE_RADIUS)
                    i, j = i[close], j[close]
                    used = forest.add(i, j + shift)
                    if len(used):
                        yield na[i[used]], nb[j[used]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0

        def thin() -> tuple[np.ndarray, np.ndarray]:
            return thinned(*map(np.concatenate, zip(*held, strict=True)))

        for link in found(batches):
            held.append(link)
            n += len(link[0])
            if n > HELD:
                held = [thin()]
                n = len(held[0][0])
                if n > HELD // 2:
                    yield pa.RecordBatch.from_arrays([*map(pa.array, held[0])], names=["a", "b"])
                    held, n = [], 0
        if held:
            yield pa.RecordBatch.from_arrays([*map(pa.array, thin())], names=["a", "b"])

    return pairs.mapInArrow(run, "a long, b long")


def dealt(members: DataFrame) -> DataFrame:
    """members(node, root, n, band, ..) -> with ``block`` and the numbers of blocks in its class and band (``own``), in the band above (``up``) and below (``down``).

    Classes that fit one block share one with others: ``own`` is 0 and ``block`` the common block.
    """
    size, whole = 16 * PICKS, ("count(*) AS rows", "sum(n) AS total")
    classes = members.groupBy("root").agg(*map(F.expr, whole)).withColumn("large", (F.col("rows") > size) | (F.col("total") > SHINGLES))
    seen = classes.where("not large").agg(F.sum("rows").alias("rows"), F.sum("total").alias("total")).first()
    common = max(1, -(-(seen["rows"] or 0) // size), -(-2 * (seen["total"] or 0) // SHINGLES))
    parts = members.join(classes.where("large").select("root"), "root").groupBy("root", "band").agg(*map(F.expr, whole))
    parts = parts.select("root", "band", F.greatest(F.ceil(F.col("rows") / (size * WHOLE)), F.ceil(F.col("total") / SHINGLES)).cast("int").alias("own"))
    side = lambda d, c: parts.select("root", (F.col("band") + d).alias("band"), F.col("own").alias(c))
    parts = cut(parts.join(side(-1, "up"), ["root", "band"], "left").join(side(1, "down"), ["root", "band"], "left").fillna(0, ["up", "down"]))
    small = F.broadcast if parts.limit(SMALL + 1).count() <= SMALL else lambda df: df
    rows = members.join(small(parts), ["root", "band"], "left").fillna(0, ["own", "up", "down"])
    block = F.when(F.col("own") == 0, F.pmod(F.xxhash64("root"), F.lit(common))).otherwise(F.pmod(F.xxhash64("node"), F.col("own")))
    return rows.withColumn("block", block.cast("int"))


PLACE = ("root", "band", "block", "own", "up", "down")


def sets_of(docs: DataFrame, rows: DataFrame, members: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """(node, shingles) and the place of each row of ``members``, hashed again from the text of the row that it names for its node."""
    few = members.limit(SMALL + 1).count() <= SMALL  # then the texts of other rows need not move
    small = F.broadcast if few else lambda df: df
    one = members.select("node", F.col("first.doc_id").alias("__id"), F.col("first.key").alias("__key"), *PLACE)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for lo in range(0, whole.num_rows, 256):
                batch = whole.slice(lo, 256)
                raw = [shingle_set(t, width).tobytes() for t in batch.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(raw, pa.binary()), *batch.columns[2:]], names=["node", "shingles", *PLACE])

    text = F.col(text_col).cast("string")
    given = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("key"), text.alias("text"))
    given = given.join(small(one), given["doc_id"].eqNullSafe(one["__id"]) & (given["key"] == one["__key"])).select("node", "text", *PLACE)
    hashed = given.mapInArrow(run, f"node long, shingles binary, root long, {', '.join(f'{c} int' for c in PLACE[1:])}")
    repeated = rows.groupBy("doc_id", "key").count().where("count > 1").limit(1).count()
    return hashed.groupBy("node").agg(*[F.first(c).alias(c) for c in ("shingles", *PLACE)]) if repeated else hashed


def overlaps(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of each set of ``a`` with each of ``b``; sets are sorted and hold no value twice."""
    if len(a) * len(b) <= 16:
        return np.array([[len(np.intersect1d(x, y, assume_unique=True)) for y in b] for x in a], dtype=np.int64)
    shared, mine = np.intersect1d(np.concatenate(a), np.concatenate(b)), []
    for sets in (a, b):
        values = np.concatenate(sets)
        at = np.minimum(np.searchsorted(shared, values), max(0, len(shared) - 1))
        hit = shared[at] == values if len(shared) else np.zeros(len(values), dtype=bool)
        mine.append((np.repeat(np.arange(len(sets)), [len(x) for x in sets])[hit], at[hit]))
    found = np.zeros((len(a), len(b)), dtype=np.int64)
    for lo in range(0, len(shared), COLUMNS):
        tables = []
        for (row, at), sets in zip(mine, (a, b), strict=True):
            inside = (at >= lo) & (at < lo + COLUMNS)
            table = np.zeros((len(sets), min(COLUMNS, len(shared) - lo)), dtype=np.float32)
            table[row[inside], at[inside] - lo] = 1
            tables.append(table)
        found += np.rint(tables[0] @ tables[1].T).astype(np.int64)  # whole numbers up to COLUMNS are exact
    return found


COLUMNS = 8192  # values of a part of the product


def linked(sets: DataFrame, least: float) -> DataFrame:
    """(a, b): links that connect all sets of one ``root`` with a Jaccard index of at least ``least``.

    Large classes meet block by block, in pairs of blocks of one band or of neighbouring ones; each pair of
    blocks is a few matrix products, left out where all sets are linked already, and returns a spanning forest.
    """
    share, size = Fraction(str(least)), 16 * PICKS
    block = lambda band, x, step, y, side: F.struct(band.alias("band"), x.cast("int").alias("x"), F.lit(step).alias("step"), y.cast("int").alias("y"), side.cast("int").alias("side"))
    none, band, at = F.lit(0), F.col("band"), F.col("block")
    over = lambda n, f: F.when(F.col(n) > 0, F.transform(F.sequence(F.lit(0), F.col(n) - 1), f)).otherwise(F.array().cast("array<struct<band:int,x:int,step:int,y:int,side:int>>"))
    own = over("own", lambda y: block(band, F.least(at, y), 0, F.greatest(at, y), at > y))
    up, down = over("up", lambda y: block(band, at, 1, y, none)), over("down", lambda y: block(band - 1, y, 1, at, F.lit(1)))
    met = F.when(F.col("own") == 0, F.array(block(none, at, 2, none, none))).otherwise(F.concat(own, up, down))
    rows = sets.select("node", "root", "shingles", F.when(F.col("own") == 0, F.lit(0)).otherwise(F.col("root")).alias("class"), F.explode(met).alias("m"))
    rows = rows.select("node", "root", "shingles", "class", "m.*")

    def run(table: pa.Table) -> pa.Table:
        node, root, side = (table.column(c).to_numpy() for c in ("node", "root", "side"))
        step, x, y = (table.column(c)[0].as_py() for c in ("step", "x", "y"))
        cross = step == 1 or (step == 0 and x != y)  # two blocks; 2: small classes
        sets = [np.frombuffer(v.as_buffer(), "<u8") for chunk in table.column("shingles").chunks for v in chunk]
        sizes, ends = np.array([len(s) for s in sets]), []
        order, forest = np.argsort(root, kind="stable"), Forest(len(table))
        for part in np.split(order, np.flatnonzero(np.diff(root[order])) + 1):
            a, b = (part[side[part] == 0], part[side[part] == 1]) if cross else (part, part)
            if not len(a) or not len(b) or len(part) < 2:
                continue
            for lo, up in itertools.product(range(0, len(a), size), range(0, len(b), size)):
                i, j = a[lo : lo + size], b[up : up + size]
                if (not cross and up < lo) or len(np.unique(forest.root[np.concatenate([i, j])])) == 1:
                    continue
                both = overlaps([sets[k] for k in i], [sets[k] for k in j])
                like = both * share.denominator >= (sizes[i][:, None] + sizes[j][None, :] - both) * share.numerator
                x, y = np.nonzero(like if cross or lo != up else np.triu(like, 1))
                used = forest.add(i[x], j[y])
                ends.append(np.stack([node[i[x[used]]], node[j[y[used]]]], axis=1))
        ends = np.concatenate(ends) if ends else np.zeros((0, 2), dtype=np.int64)
        return pa.table({"a": pa.array(ends[:, 0]), "b": pa.array(ends[:, 1])})

    return rows.groupBy("class", "band", "x", "step", "y").applyInArrow(run, "a long, b long")


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, least: float = 0.8) -> tuple[DataFrame, DataFrame]:
    """Rows (doc_id, key, node) of ``docs``, and (node, root): one root for each class of linked shingle sets.

    Wide fingerprints connect the candidates to classes, and inside each class all sets are compared with
    all others, exactly.  A set travels once for each block of its class, so the sets moved grow with
    the square of a class over the size of a block, and no row is made for a pair.
    """
    rows = staged(sketches(docs, id_col, text_col, width), "near-sketches")
    reps = cut(rows.groupBy("node", "n", *[f"w{k}" for k in range(WORDS)]).agg(F.min(F.struct("doc_id", "key")).alias("first")))
    ranks = reps.select("node", F.col("node").alias("rank"))
    candidates = components(cut(wide_links(reps, least)), ranks)
    members = cut(candidates.select("node", "root").join(reps.select("node", "n", "first"), "node").withColumn("band", bands(least)))
    found = linked(sets_of(docs, rows, cut(dealt(members)), id_col, text_col, width), least)
    return rows.select("doc_id", "key", "node"), components(cut(found), ranks).select("node", "root")


def keep_first(docs: DataFrame, rows: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each class of rows(doc_id, key, root): of smallest id (null ids last), then of smallest key."""
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key")
    first = rows.groupBy("root").agg(F.min(order).alias("f")).select(F.col("f.doc_id").alias("doc_id"), F.col("f.key").alias("key"))
    [name] = fresh(docs.columns, "__key")
    keyed = docs.withColumn(name, F.xxhash64(F.col(text_col).cast("string")))
    kept = keyed.join(first, keyed[id_col].eqNullSafe(first["doc_id"]) & (keyed[name] == first["key"]), "left_semi")
    repeated = rows.groupBy("doc_id", "key").count().where("count > 1").limit(1).count()
    return (kept.dropDuplicates([id_col, name]) if repeated else kept).drop(name)


def keep_one_near(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """``docs`` with one row of each class of near copies (Jaccard index of word shingle sets, linked ones together)."""
    rows, roots = near_copies(docs, id_col, text_col, **options)
    classed = rows.join(roots, "node", "left").select("doc_id", "key", F.coalesce("root", "node").alias("root"))
    return keep_first(docs, classed, id_col, text_col)
