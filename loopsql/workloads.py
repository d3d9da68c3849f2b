"""The experiments on the given tables: registered queries, and the SQL that they are held against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .algebra.lower import Lowering
from .apps import graphs, nmf, reachability
from .apps.kmeans import assign_nearest, kmeans
from .apps.pagerank import pagerank, personalized_pagerank, rwr
from .baselines import handwritten, structure_shuffle
from .baselines.reference import pagerank_reference
from .functions.vectors import embeddings, lineitem4
from .incremental import reassign as re_set
from .incremental import rules
from .incremental.filters import AdaptiveFreeze, CarryFilter, ThresholdFilter
from .incremental.groupby_rules import Grouping
from .incremental.rules import Updated
from .incremental.update_algebra import apply_update, detect_delta, diff
from .lang.parser import parse_program
from .measures.compare import compare_levels, eps_sweep
from .operators import as_of_join, range_join, top_per_group
from .rewrite.pipeline import optimize
from .sources.readers import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


# --- graphs ---------------------------------------------------------------------------------

PART_SEQ = """SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dest FROM lineitem a JOIN lineitem b
    ON a.l_orderkey = b.l_orderkey AND b.l_linenumber = a.l_linenumber + 1 WHERE a.l_partkey <> b.l_partkey"""
WORD_SUCC = """SELECT DISTINCT w[i] AS src, w[i + 1] AS dest FROM (SELECT w, unnest(range(1, len(w))) AS i
    FROM (SELECT regexp_extract_all(text, '[a-z]+') AS w FROM documents)) WHERE w[i] <> w[i + 1]"""
USER_SEQ = """SELECT DISTINCT src, dest FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dest FROM events)
    WHERE dest IS NOT NULL AND src <> dest"""
TRADE = """SELECT unnest([c, s]) AS src, unnest([s, c]) AS dest FROM (SELECT DISTINCT 2 * o_custkey AS c, 2 * l_suppkey + 1 AS s
    FROM orders JOIN lineitem ON o_orderkey = l_orderkey)"""
PAGE_LINKS = """SELECT DISTINCT src, dest FROM (SELECT regexp_extract(url, '://([^/?#]*)', 1) AS src,
    unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS dest FROM pages) WHERE src <> dest"""


def part_edges(spark: SparkSession, d: str) -> DataFrame:
    return graphs.part_seq(table(spark, d, "lineitem"))


def word_edges(spark: SparkSession, d: str) -> DataFrame:
    return graphs.word_succ(table(spark, d, "documents"))


def trade_edges(spark: SparkSession, d: str) -> DataFrame:
    return graphs.trade(table(spark, d, "orders"), table(spark, d, "lineitem"))


query(PART_SEQ, "graph_part_seq")(part_edges)
query(WORD_SUCC, "graph_word_succ")(word_edges)
query(USER_SEQ, "graph_user_seq")(lambda spark, d: graphs.user_seq(table(spark, d, "events")))
query(TRADE, "graph_trade")(trade_edges)
query(PAGE_LINKS, "graph_page_links")(lambda spark, d: graphs.page_links(table(spark, d, "pages")))
query(f"SELECT src, count(*) AS count FROM ({PART_SEQ}) GROUP BY src", "graph_out_degree")(lambda spark, d: graphs.out_degree(part_edges(spark, d)))


# --- ranking --------------------------------------------------------------------------------


def scaled(df: DataFrame, n: int, digits: int = 6) -> DataFrame:
    """Scores in units of the mean, rounded."""
    return df.select("id", (F.round(F.col("score") * n, digits) + F.lit(0.0)).alias("score"))


def ranked(edges: DataFrame, **options) -> DataFrame:
    edges = edges.persist()
    n = graphs.nodes(edges).count()
    out = scaled(pagerank(edges, **options).df, n)
    edges.unpersist()
    return out


def walk_head(edges: str, damping: float = 0.85, sources: str | None = None) -> str:
    share = "1 / N" if sources is None else f"(CASE WHEN n.id IN ({sources}) THEN 1.0 ELSE 0 END) / (SELECT count(*) FROM n WHERE id IN ({sources}))"
    return f"""WITH e AS MATERIALIZED ({edges}), n AS MATERIALIZED (SELECT DISTINCT unnest([src, dest]) AS id FROM e),
        c AS (SELECT count(*)::DOUBLE AS N FROM n), o AS (SELECT src, count(*) AS k FROM e GROUP BY src),
        v AS MATERIALIZED (SELECT e.src, e.dest, {damping}::DOUBLE / k AS w FROM e JOIN o USING (src)),
        j AS MATERIALIZED (SELECT n.id, (1 - {damping}::DOUBLE) * ({share}) AS jump FROM n, c),
        x0 AS MATERIALIZED (SELECT id, 1 / N AS s FROM n, c)"""


def walk_step(i: int) -> str:
    return f""", x{i} AS MATERIALIZED (SELECT j.id, any_value(j.jump) + coalesce(sum(t.m), 0) AS s FROM j
        LEFT JOIN (SELECT v.dest AS id, v.w * x.s AS m FROM v JOIN x{i - 1} x ON v.src = x.id) t USING (id) GROUP BY j.id)"""


def walk_sql(edges: str, steps: int, **options) -> str:
    """Scores after a fixed number of steps."""
    return walk_head(edges, **options) + "".join(walk_step(i) for i in range(1, steps + 1)) + f" SELECT id, round(s * N, 6) + 0.0 AS score FROM x{steps}, c"


def settled_sql(edges: str, most: int, frac: float, pick: str = "score") -> str:
    """Scores of the first step in which no score moved by frac / N; or the curve of moving scores."""
    text = walk_head(edges) + "".join(walk_step(i) for i in range(1, most + 1))
    far = [f"SELECT {i} AS i, (SELECT count(*) FROM x{i} a JOIN x{i - 1} b USING (id), c WHERE abs(a.s - b.s) >= {frac} / N) AS far" for i in range(1, most + 1)]
    text += f", f AS MATERIALIZED ({' UNION ALL '.join(far)}), k AS (SELECT min(i) AS i FROM f WHERE far = 0)"
    if pick == "curve":
        return text + " SELECT f.i::BIGINT AS iteration, far::BIGINT AS unconverged FROM f, k WHERE f.i <= k.i"
    return text + " SELECT id, round(s * N, 6) + 0.0 AS score FROM c, (" + " UNION ALL ".join(f"SELECT x.id, x.s FROM x{i} x, k WHERE k.i = {i}" for i in range(1, most + 1)) + ")"


def filtered_sql(edges: str, rounds: int, frac: float, carry: bool = False, period: int = 0) -> str:
    """The delta loop for a number of rounds: deltas under the threshold are dropped, or carried to the next round.

    With a ``period``, keys whose deltas were carried are frozen until the next round that it divides.
    Rounds in which no delta reaches the threshold change nothing, so more rounds than the loop takes do no harm.
    """
    text = walk_head(edges) + walk_step(1) + ", d1 AS MATERIALIZED (SELECT x1.id, x1.s - x0.s AS d FROM x1 JOIN x0 USING (id))"
    reaches = f"round(abs(d) / ({frac} / N), 9) >= 1"
    for i in range(1, rounds + 1):
        frozen = f" AND id NOT IN (SELECT id FROM r{i - 1})" if period and i > 1 and i % period else ""
        text += f", k{i} AS MATERIALIZED (SELECT id, d FROM d{i}, c WHERE {reaches}{frozen})"
        if carry:
            text += f", r{i} AS MATERIALIZED (SELECT id, d FROM d{i} WHERE d <> 0 AND id NOT IN (SELECT id FROM k{i}))"
        if i < rounds:
            more = f" UNION ALL SELECT id, d FROM r{i}" if carry else ""
            text += f", d{i + 1} AS MATERIALIZED (SELECT id, sum(d) AS d FROM (SELECT v.dest AS id, v.w * k.d AS d FROM v JOIN k{i} k ON v.src = k.id{more}) GROUP BY id)"
    parts = " UNION ALL ".join(f"SELECT * FROM k{i}" for i in range(1, rounds + 1))
    return text + f" SELECT id, round(sum(s) * any_value(N), 6) + 0.0 AS score FROM (SELECT * FROM x0 UNION ALL {parts}), c GROUP BY id"


def simple_sql(edges: str, steps: int) -> str:
    text = walk_head(edges, 1.0)
    for i in range(1, steps + 1):
        text += f", x{i} AS MATERIALIZED (SELECT v.dest AS id, sum(v.w * x.s) AS s FROM v JOIN x{i - 1} x ON v.src = x.id GROUP BY v.dest)"
    return text + f" SELECT id, round(s * N, 6) + 0.0 AS score FROM x{steps}, c"


for _level, _short in (("default", "default"), ("view", "view"), ("view+inc", "inc")):
    query(simple_sql(PART_SEQ, 5), f"pagerank_simple_{_short}")(lambda spark, d, level=_level: ranked(part_edges(spark, d), variant="simple", level=level, iterations=5))
    query(settled_sql(PART_SEQ, 8, 0.01), f"pagerank_damped_{_short}{'_exact' if _short == 'inc' else ''}")(
        lambda spark, d, level=_level: ranked(part_edges(spark, d), level=level)
    )
for _level, _store, _name in (
    ("view", "dfs", "view_dfs"), ("view", "checkpoint", "view_checkpoint"), ("default", "dfs", "default_dfs"), ("view+inc", "dfs", "inc_dfs"),
):
    query(settled_sql(PART_SEQ, 8, 0.01), f"pagerank_damped_{_name}")(lambda spark, d, level=_level, store=_store: ranked(part_edges(spark, d), level=level, store=store))
query(settled_sql(WORD_SUCC, 30, 0.01), "pagerank_words_view")(lambda spark, d: ranked(word_edges(spark, d), level="view"))


def _filtered(spark: SparkSession, d: str, edges, frac: float, make, rounds: int | None = None) -> DataFrame:
    graph = edges(spark, d).persist()
    n = graphs.nodes(graph).count()
    out = scaled(pagerank(graph, eps_frac=frac, level="view+inc", filter=make(frac / n), iterations=rounds).df, n)
    graph.unpersist()
    return out


query(filtered_sql(WORD_SUCC, 20, 0.01), "pagerank_words_filtered")(lambda spark, d: _filtered(spark, d, word_edges, 0.01, ThresholdFilter))
query(filtered_sql(WORD_SUCC, 36, 0.001), "pagerank_words_filtered_fine")(lambda spark, d: _filtered(spark, d, word_edges, 0.001, ThresholdFilter))
query(filtered_sql(PART_SEQ, 12, 0.001), "pagerank_part_filtered")(lambda spark, d: _filtered(spark, d, part_edges, 0.001, ThresholdFilter))
# keys thaw only every fourth round, so this loop takes far more rounds than SQL can unroll: a fixed number of them
query(filtered_sql(WORD_SUCC, 12, 0.01, True, 4), "pagerank_adaptive")(lambda spark, d: _filtered(spark, d, word_edges, 0.01, AdaptiveFreeze, 12))
query(filtered_sql(PART_SEQ, 12, 0.01, True), "pagerank_carry")(lambda spark, d: _filtered(spark, d, part_edges, 0.01, CarryFilter))
@query(walk_sql(PART_SEQ, 5))
def pagerank_handwritten(spark: SparkSession, d: str) -> DataFrame:
    edges = part_edges(spark, d).persist()
    out = scaled(handwritten.pagerank(edges, iterations=5), _n(spark, edges))
    edges.unpersist()
    return out


query(settled_sql(PART_SEQ, 8, 0.01, "curve"), "convergence_curve_part")(
    lambda spark, d: pagerank(part_edges(spark, d), level="view").history_frame().select("iteration", "unconverged")
)


def _n(spark: SparkSession, edges: DataFrame) -> int:
    return graphs.nodes(edges).count()


query(walk_sql(PART_SEQ, 60), "pagerank_reference")(lambda spark, d: scaled(pagerank_reference(part_edges(spark, d), finer=1e9), _n(spark, part_edges(spark, d))))


@query(walk_sql(PART_SEQ, 5, sources="1, 2, 3"))
def ppr_part(spark: SparkSession, d: str) -> DataFrame:
    edges = part_edges(spark, d).persist()
    out = scaled(personalized_pagerank(edges, spark.range(1, 4), level="view", iterations=5).df, _n(spark, edges))
    edges.unpersist()
    return out


@query(walk_sql(TRADE, 6, sources="2"))
def rwr_trade(spark: SparkSession, d: str) -> DataFrame:
    edges = trade_edges(spark, d).persist()
    out = scaled(rwr(edges, 2, level="view+inc", iterations=6).df, _n(spark, edges))
    edges.unpersist()
    return out


# Depots that refill each other along lanes of some capacity.  The lanes carry the stock of their origin, which is
# the redundancy that decomposition and view lifting remove.
DEPOTS = """
table lanes(origin key, target key, cap, stock)
initialize
  room = select origin, sum(cap) as total from lanes group by origin;
  lane = lanes;
iterate
  set depot = select l.target as place, sum(l.cap * l.stock / room.total) as stock from room, lane l where room.origin = l.origin group by l.target;
  set lane = select l.cap, l.origin, depot.stock, l.target from depot, lane l where l.origin = depot.place;
until |old.stock - new.stock| < 0.1 on depot max 9
return depot;
"""
LANES = f"SELECT src AS origin, dest AS target, 1 + (src + dest) % 7 AS cap, 1.0 + src % 3 AS stock FROM ({PART_SEQ})"


def lanes(spark: SparkSession, d: str) -> DataFrame:
    edges = part_edges(spark, d)
    return edges.select(
        F.col("src").alias("origin"), F.col("dest").alias("target"), (1 + (F.col("src") + F.col("dest")) % 7).alias("cap"), (F.lit(1.0) + F.col("src") % 3).alias("stock")
    )


def made(program, base: dict[str, DataFrame]) -> dict[str, DataFrame]:
    """All tables that a program initialises."""
    lower = Lowering(dict(base))
    for name, q in program.inits:
        lower.tables[name] = lower(q)
    return lower.tables


@query(f"WITH l AS ({LANES}), r AS (SELECT origin, sum(cap) AS total FROM l GROUP BY origin) SELECT origin, target, cap, total::BIGINT AS total FROM l JOIN r USING (origin)")
def invariant_view_part(spark: SparkSession, d: str) -> DataFrame:
    """The one view that the rewrites of the depots' program leave."""
    p = optimize(parse_program(DEPOTS)).program
    return made(p, {"lanes": lanes(spark, d)})[next(v for v in p.views)].select("origin", "target", "cap", "total")


@query(LANES)
def decompose_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    """The variant and the invariant half of the lanes, joined again."""
    p = optimize(parse_program(DEPOTS), disable={"identity", "lift_subqueries", "demote"}).program
    halves = made(p, {"lanes": lanes(spark, d)})
    return halves["lane_var"].join(halves["lane_inv"], "origin").select("origin", "target", "cap", "stock")


TRIPS = """
table trips(trip key, spot, fare, zone)
table first(zone key, spot)
initialize
  ride = trips;
  zones = first;
iterate
  set ride = select r.trip, min_by(z.zone, distance(r.spot, z.spot)) as zone, r.fare, r.spot from ride r, zones z group by r.trip, r.fare, r.spot;
  set zones = select zone, avg(spot) as spot from ride group by zone;
until distance(old.spot, new.spot) < 2 on zones max 9
return zones;
"""


@query("SELECT vec_id AS trip, label AS fare, embedding::DOUBLE[] AS spot, 0 AS zone FROM embeddings")
def decompose_roundtrip_points(spark: SparkSession, d: str) -> DataFrame:
    """The same of points, split by their own key."""
    points = table(spark, d, "embeddings").select(F.col("vec_id").alias("trip"), F.col("embedding").cast("array<double>").alias("spot"), F.col("label").alias("fare"), F.lit(0).alias("zone"))
    p = optimize(parse_program(TRIPS), disable={"identity", "lift_subqueries", "demote"}).program
    halves = made(p, {"trips": points, "first": points.select("zone", "spot").limit(1)})
    return halves["ride_var"].join(halves["ride_inv"], "trip").select("trip", "fare", "spot", "zone")


@query(f"""WITH e AS ({PART_SEQ}), n AS (SELECT DISTINCT unnest([src, dest]) AS id FROM e), o AS (SELECT src, count(*) AS k FROM e GROUP BY src),
    s AS (SELECT e.dest AS id, sum(1.0 / (SELECT count(*) FROM n) / o.k) AS r FROM e JOIN o USING (src) GROUP BY e.dest)
    SELECT n.id, round(coalesce(r, 0) * (SELECT count(*) FROM n), 6) + 0.0 AS score, (SELECT count(*) FROM e WHERE e.src = n.id) AS links FROM n LEFT JOIN s USING (id)""")  # fmt: skip
def structure_shuffle_step(spark: SparkSession, d: str) -> DataFrame:
    edges = part_edges(spark, d)
    out = structure_shuffle.pagerank_step(structure_shuffle.start(edges))
    return out.select("id", (F.round(F.col("rank") * _n(spark, edges), 6) + F.lit(0.0)).alias("score"), F.size("neighbours").cast("long").alias("links"))


@query()
def eps_sweep_pagerank(spark: SparkSession, d: str) -> DataFrame:
    """Errors and rank correlation of the word graph's filtered and plain runs at two thresholds."""
    edges = word_edges(spark, d).persist()
    out = eps_sweep(edges).drop("seconds")
    edges.unpersist()
    return out


@query()
def levels_pagerank(spark: SparkSession, d: str) -> DataFrame:
    """Rounds of the three levels on two stores (the seconds are in the frame that ``compare_levels`` returns)."""
    edges = part_edges(spark, d).persist()
    out = compare_levels(spark, lambda level, store: pagerank(edges, level=level, store=store)).select("level", "store", "iterations")
    edges.unpersist()
    return out


@query()
def levels_kmeans(spark: SparkSession, d: str) -> DataFrame:
    points = embeddings(table(spark, d, "embeddings")).persist()
    out = compare_levels(spark, lambda level, store: kmeans(points, 10, 1e-9, level=level, store=store)).select("level", "store", "iterations")
    points.unpersist()
    return out


# --- clustering -----------------------------------------------------------------------------

EMBEDDED = "SELECT vec_id AS id, embedding::DOUBLE[] AS pos FROM embeddings"
LINES = """SELECT row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS id,
    [l_quantity, l_extendedprice / 1000, l_discount * 100, l_tax * 100]::DOUBLE[] AS pos FROM lineitem"""


def kmeans_sql(points: str, k: int, steps: int, dim: int) -> str:
    text = f"WITH p AS MATERIALIZED ({points}), c0 AS MATERIALIZED (SELECT row_number() OVER (ORDER BY id) AS id, pos FROM (SELECT * FROM p ORDER BY id LIMIT {k}))"
    mean = ", ".join(f"avg(pos[{i + 1}])" for i in range(dim))
    for s in range(1, steps + 1):
        text += f""", a{s} AS MATERIALIZED (SELECT p.id, any_value(p.pos) AS pos, arg_min(c.id, (list_distance(p.pos, c.pos), c.id)) AS cid FROM p, c{s - 1} c GROUP BY p.id),
            c{s} AS MATERIALIZED (SELECT cid AS id, [{mean}] AS pos FROM a{s} GROUP BY cid)"""
    return text + f" SELECT id, i::INT AS dim, round(pos[i], 6) + 0.0 AS value FROM (SELECT id, pos, unnest(range(1, {dim + 1})) AS i FROM c{steps})"


def long_form(centers: DataFrame) -> DataFrame:
    rows = centers.select("id", F.posexplode("pos").alias("dim", "value"))
    return rows.select("id", (F.col("dim") + 1).alias("dim"), (F.round("value", 6) + F.lit(0.0)).alias("value"))


for _level, _short in (("default", "default"), ("view", "view"), ("view+inc", "inc")):
    # steps after convergence change nothing, so the 24 of the SQL agree with a loop that needs no more (12 at sf0.01; 43 at sf0.1, where they differ)
    query(kmeans_sql(EMBEDDED, 10, 24, 64), f"kmeans_embed_{_short}")(
        lambda spark, d, level=_level: long_form(kmeans(embeddings(table(spark, d, "embeddings")), 10, 1e-9, level=level).df)
    )
    query(kmeans_sql(LINES, 20, 4, 4), f"kmeans_lineitem_{_short}")(
        lambda spark, d, level=_level: long_form(kmeans(lineitem4(table(spark, d, "lineitem")), 20, 1e-9, level=level, iterations=4).df)
    )
query(kmeans_sql(EMBEDDED, 10, 24, 64), "kmeans_embed_inc_dfs")(
    lambda spark, d: long_form(kmeans(embeddings(table(spark, d, "embeddings")), 10, 1e-9, level="view+inc", store="dfs").df)
)
query(kmeans_sql(EMBEDDED, 10, 3, 64), "kmeans_handwritten")(
    lambda spark, d: long_form(handwritten.kmeans(embeddings(table(spark, d, "embeddings")), _first(spark, d), iterations=3))
)


def _first(spark: SparkSession, d: str) -> DataFrame:
    from .functions.vectors import first_k

    return first_k(embeddings(table(spark, d, "embeddings")), 10)


@query(f"""WITH p AS ({EMBEDDED}), c AS (SELECT row_number() OVER (ORDER BY id) AS id, pos FROM (SELECT * FROM p ORDER BY id LIMIT 10))
    SELECT p.id, arg_min(c.id, (list_distance(p.pos, c.pos), c.id)) AS cid, round(min(list_distance(p.pos, c.pos)), 6) + 0.0 AS dist FROM p, c GROUP BY p.id""")  # fmt: skip
def assign_nearest_embed(spark: SparkSession, d: str) -> DataFrame:
    points = embeddings(table(spark, d, "embeddings"))
    return assign_nearest(points, _first(spark, d)).select("id", "cid", (F.round("dist", 6) + F.lit(0.0)).alias("dist"))


@query()
def kmeans_lineitem_filtered(spark: SparkSession, d: str) -> DataFrame:
    """Counters of the filtered incremental clustering."""
    out = kmeans(lineitem4(table(spark, d, "lineitem")), 20, 0.1, level="view+inc", filter=ThresholdFilter(0.1))
    return out.history_frame().select("iteration", "unconverged", "delta_rows", "fallback_keys", "distance_evals")


@query()
def kmeans_lineitem_settled(spark: SparkSession, d: str) -> DataFrame:
    """Fifty centers, to the threshold and without a filter."""
    return long_form(kmeans(lineitem4(table(spark, d, "lineitem")), 50, 0.1, level="view+inc").df)


# --- factorisation --------------------------------------------------------------------------

NATION_BRAND = """SELECT c_nationkey AS i, p_brand AS j, sum(l_quantity) AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey
    JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey GROUP BY 1, 2"""


def nmf_sql(matrix: str, rank: int, steps: int) -> str:
    begin = lambda t, k: ", ".join(f"('0x' || substr(md5(concat_ws('|', '{t}', {k}::VARCHAR, '{f}')), 1, 6))::UBIGINT::DOUBLE / 16777216.0 + 0.1" for f in range(rank))
    text = f"""WITH m AS MATERIALIZED (SELECT * FROM ({matrix}) WHERE v > 0), w0 AS MATERIALIZED (SELECT i, [{begin("w", "i")}] AS a FROM (SELECT DISTINCT i FROM m)),
        h0 AS MATERIALIZED (SELECT j, [{begin("h", "j")}] AS a FROM (SELECT DISTINCT j FROM m))"""
    for s in range(1, steps + 1):
        for new, key, fixed, other, n in (("h", "j", f"w{s - 1}", "i", s), ("w", "i", f"h{s}", "j", s)):
            gram = ", ".join(f"sum(a[{f + 1}] * a[{g + 1}]) AS g{f}_{g}" for f in range(rank) for g in range(rank))
            top = ", ".join(f"sum(f.a[{f + 1}] * m.v) AS t{f}" for f in range(rank))
            below = lambda f: " + ".join(f"g{f}_{g} * o.a[{g + 1}]" for g in range(rank))
            value = ", ".join(f"o.a[{f + 1}] * coalesce(t{f}, 0) / ({below(f)} + 1e-12)" for f in range(rank))
            text += f""", {new}{n} AS MATERIALIZED (SELECT o.{key}, [{value}] AS a FROM {new}{n - 1} o LEFT JOIN (SELECT m.{key}, {top} FROM m JOIN {fixed} f USING ({other}) GROUP BY m.{key}) t
                USING ({key}), (SELECT {gram} FROM {fixed}) g)"""
    part = lambda t, k: f"SELECT '{t}' AS factor, {k}::VARCHAR AS key, unnest(range(1, {rank + 1}))::INT AS f, unnest(a) AS x FROM {t}{steps}"
    return text + f" SELECT factor, key, f, round(x, 6) + 0.0 AS value FROM ({part('w', 'i')} UNION ALL {part('h', 'j')})"


def factor_rows(f: nmf.Factors) -> DataFrame:
    one = lambda df, name, key, col: df.select(F.lit(name).alias("factor"), F.col(key).cast("string").alias("key"), F.posexplode(col).alias("f", "value"))
    both = one(f.w, "w", "i", "w").unionByName(one(f.h, "h", "j", "h"))
    return both.select("factor", "key", (F.col("f") + 1).alias("f"), (F.round("value", 6) + F.lit(0.0)).alias("value"))


def trade_matrix(spark: SparkSession, d: str) -> DataFrame:
    return nmf.nation_brand(*(table(spark, d, t) for t in ("customer", "orders", "lineitem", "part")))


for _level in ("default", "view"):
    query(nmf_sql(NATION_BRAND, 4, 5), f"nmf_trade_{_level}")(lambda spark, d, level=_level: factor_rows(nmf.nmf(trade_matrix(spark, d), 4, 5, level=level)))
query(name="nmf_docword")(lambda spark, d: factor_rows(nmf.nmf(nmf.doc_word(table(spark, d, "documents")), 4, 2)))


# --- reachability ---------------------------------------------------------------------------


@query(f"""WITH RECURSIVE e AS MATERIALIZED (SELECT src, dest FROM ({USER_SEQ}) UNION SELECT dest, src FROM ({USER_SEQ})),
    r AS (SELECT DISTINCT src AS id, src AS x FROM e UNION SELECT e.dest, r.x FROM r JOIN e ON r.id = e.src)
    SELECT id, min(x) AS component FROM r GROUP BY id""")  # fmt: skip
def components_user(spark: SparkSession, d: str) -> DataFrame:
    return reachability.components(graphs.user_seq(table(spark, d, "events")))


@query(f"""WITH RECURSIVE e AS MATERIALIZED ({PART_SEQ}), r AS (SELECT 1::BIGINT AS id, 0 AS level UNION SELECT e.dest, r.level + 1 FROM r JOIN e ON r.id = e.src WHERE r.level < 12)
    SELECT id, min(level) AS level FROM r GROUP BY id""")  # fmt: skip
def bfs_levels_part(spark: SparkSession, d: str) -> DataFrame:
    return reachability.bfs_levels(part_edges(spark, d), 1)


def labels_sql(edges: str, rounds: int) -> str:
    text = f"WITH e AS MATERIALIZED (SELECT src, dest FROM ({edges}) UNION SELECT dest, src FROM ({edges})), l0 AS MATERIALIZED (SELECT DISTINCT src AS id, src AS label FROM e)"
    for i in range(1, rounds + 1):
        text += f", l{i} AS MATERIALIZED (SELECT id, arg_min(label, (-n, label)) AS label FROM (SELECT e.dest AS id, l.label, count(*) AS n FROM e JOIN l{i - 1} l ON e.src = l.id GROUP BY ALL) GROUP BY id)"
    return text + f" SELECT id, label FROM l{rounds}"


query(labels_sql(PART_SEQ, 3), "label_propagation_part")(lambda spark, d: reachability.label_propagation(part_edges(spark, d), 3))


# --- update algebra and distribution rules --------------------------------------------------


def orders_update(spark: SparkSession, d: str) -> Updated:
    """Orders with half a unit added to the price of every seventh one."""
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice")
    delta = orders.where("o_orderkey % 7 = 0").select("o_orderkey", F.lit(0.5).alias("o_totalprice"))
    return Updated(orders, delta, ("o_orderkey",), ("o_totalprice",))


def customer_update(spark: SparkSession, d: str) -> Updated:
    """Customers with a new segment for every fifth one: an enumeration, replaced."""
    customers = table(spark, d, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    delta = customers.where("c_custkey % 5 = 0").select("c_custkey", F.lit("MACHINERY").alias("c_mktsegment"))
    return Updated(customers, delta, ("c_custkey",), ("c_mktsegment",))


NEW_ORDERS = """SELECT o_orderkey, o_custkey, o_orderstatus, o_totalprice + CASE WHEN o_orderkey % 7 = 0 THEN 0.5 ELSE 0 END AS o_totalprice FROM orders"""
NEW_CUSTOMERS = "SELECT c_custkey, c_nationkey, CASE WHEN c_custkey % 5 = 0 THEN 'MACHINERY' ELSE c_mktsegment END AS c_mktsegment FROM customer"


def rounded(df: DataFrame, *cols: str) -> DataFrame:
    return df.select(*[(F.round(c, 4) + F.lit(0.0)).alias(c) if c in cols else F.col(c) for c in df.columns])


@query(f"SELECT o_orderkey, o_custkey, o_orderstatus, round(o_totalprice, 4) + 0.0 AS o_totalprice FROM ({NEW_ORDERS}) WHERE o_orderstatus = 'F'")
def rule_select(spark: SparkSession, d: str) -> DataFrame:
    return rounded(rules.select(orders_update(spark, d), F.col("o_orderstatus") == "F", {"o_orderstatus"}).applied(), "o_totalprice")


@query(f"SELECT o_orderkey, round(o_totalprice, 4) + 0.0 AS o_totalprice FROM ({NEW_ORDERS})")
def rule_project_keep(spark: SparkSession, d: str) -> DataFrame:
    return rounded(rules.project(orders_update(spark, d), ["o_orderkey", "o_totalprice"]).applied(), "o_totalprice")


@query(f"SELECT o_orderkey, o_custkey FROM ({NEW_ORDERS})")
def rule_project_drop(spark: SparkSession, d: str) -> DataFrame:
    return rules.project(orders_update(spark, d), ["o_orderkey", "o_custkey"])


@query(f"SELECT o_orderkey, o_custkey, o_orderstatus, round(o_totalprice, 4) + 0.0 AS o_totalprice, c_nationkey, c_mktsegment FROM ({NEW_ORDERS}) JOIN ({NEW_CUSTOMERS}) ON o_custkey = c_custkey")
def rule_join(spark: SparkSession, d: str) -> DataFrame:
    """Both sides updated: a number on the left, an enumeration on the right."""
    customers = customer_update(spark, d)
    right = Updated(customers.table.withColumnRenamed("c_custkey", "o_custkey"), customers.delta.withColumnRenamed("c_custkey", "o_custkey"), ("o_custkey",), customers.modified)
    out = rules.join(orders_update(spark, d), right, ["o_custkey"])
    return rounded(out.applied().select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "c_nationkey", "c_mktsegment"), "o_totalprice")


@query(f"SELECT o_orderstatus, round(sum(o_totalprice), 2) + 0.0 AS total FROM ({NEW_ORDERS}) GROUP BY o_orderstatus")
def rule_groupby_sum(spark: SparkSession, d: str) -> DataFrame:
    out = rules.groupby_sum(orders_update(spark, d), ["o_orderstatus"], "o_totalprice", "total").applied()
    return out.select("o_orderstatus", (F.round("total", 2) + F.lit(0.0)).alias("total"))


@query(f"SELECT o_orderstatus, count(*) AS n FROM ({NEW_ORDERS}) GROUP BY o_orderstatus")
def rule_groupby_count(spark: SparkSession, d: str) -> DataFrame:
    return rules.groupby_count(orders_update(spark, d), ["o_orderstatus"], "n")


LINES_BY_PART = Grouping(("l_partkey",), (("total", "sum", "l_quantity"), ("n", "count", "l_quantity"), ("mean", "avg", "l_quantity"), ("least", "min", "l_quantity"), ("most", "max", "l_quantity")))
_AGGS = "round(sum(l_quantity), 4) + 0.0 AS total, count(l_quantity) AS n, round(avg(l_quantity), 6) + 0.0 AS mean, min(l_quantity) AS least, max(l_quantity) AS most"


def neat(df: DataFrame) -> DataFrame:
    return df.select("l_partkey", (F.round("total", 4) + F.lit(0.0)).alias("total"), "n", (F.round("mean", 6) + F.lit(0.0)).alias("mean"), "least", "most")


def lines(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Line items of three orders of four, and those of every fourth."""
    rows = table(spark, d, "lineitem").select("l_partkey", "l_quantity", "l_orderkey")
    return rows.where("l_orderkey % 4 <> 0"), rows.where("l_orderkey % 4 = 0")


@query(f"SELECT l_partkey, {_AGGS} FROM lineitem GROUP BY l_partkey")
def groupby_insert(spark: SparkSession, d: str) -> DataFrame:
    old, new = lines(spark, d)
    return neat(LINES_BY_PART.result(LINES_BY_PART.insert(LINES_BY_PART.state(old), new)))


@query(f"SELECT l_partkey, {_AGGS} FROM lineitem WHERE l_orderkey % 4 <> 0 GROUP BY l_partkey")
def groupby_delete(spark: SparkSession, d: str) -> DataFrame:
    left, gone = lines(spark, d)
    state, _ = LINES_BY_PART.delete(LINES_BY_PART.state(left.unionByName(gone)), gone, left)
    return neat(LINES_BY_PART.result(state))


_FLAGGED = "CASE WHEN l_quantity > 40 THEN 'L' ELSE l_returnflag END"


@query(f"SELECT l_orderkey, l_linenumber, l_partkey, l_quantity, {_FLAGGED} AS l_returnflag FROM lineitem")
def reassign_flags(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_returnflag")
    return re_set.apply_signed(rows, re_set.reassign_delta(rows, "l_returnflag", F.expr(_FLAGGED)))


@query(f"SELECT {_FLAGGED} AS l_returnflag, round(sum(l_quantity), 2) + 0.0 AS total, count(*) AS n FROM lineitem GROUP BY 1")
def reassign_groups(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem").select("l_orderkey", "l_quantity", "l_returnflag")
    g = Grouping(("l_returnflag",), (("total", "sum", "l_quantity"), ("n", "count", "l_quantity")))
    out = g.result(re_set.group_after_reassign(g.state(rows), g, re_set.reassign_delta(rows, "l_returnflag", F.expr(_FLAGGED))))
    return out.select("l_returnflag", (F.round("total", 2) + F.lit(0.0)).alias("total"), "n")


def raised(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Parts, and a raise of price and size of every third one."""
    parts = table(spark, d, "part").select("p_partkey", "p_brand", "p_size", "p_retailprice")
    return parts, parts.where("p_partkey % 3 = 0").select("p_partkey", F.lit(1).alias("p_size"), F.lit(2.5).alias("p_retailprice"))


_RAISED = "p_size + CASE WHEN p_partkey % 3 = 0 THEN 1 ELSE 0 END AS p_size, round(p_retailprice + CASE WHEN p_partkey % 3 = 0 THEN 2.5 ELSE 0 END, 4) + 0.0 AS p_retailprice"


@query(f"SELECT p_partkey, p_brand, {_RAISED} FROM part")
def update_two_columns(spark: SparkSession, d: str) -> DataFrame:
    parts, delta = raised(spark, d)
    return rounded(apply_update(parts, delta, ["p_partkey"], ["p_size", "p_retailprice"]), "p_retailprice")


@query("SELECT p_partkey, CASE WHEN p_partkey % 3 = 0 THEN 1 ELSE 0 END AS p_size, CASE WHEN p_partkey % 3 = 0 THEN 2.5 ELSE 0 END + 0.0 AS p_retailprice FROM part")
def difference(spark: SparkSession, d: str) -> DataFrame:
    parts, delta = raised(spark, d)
    return rounded(diff(apply_update(parts, delta, ["p_partkey"], ["p_size", "p_retailprice"]), parts, ["p_partkey"], ["p_size", "p_retailprice"]), "p_retailprice")


@query("SELECT p_partkey, 1 AS p_size, 2.5 AS p_retailprice FROM part WHERE p_partkey % 3 = 0")
def delta_detect_numeric(spark: SparkSession, d: str) -> DataFrame:
    parts, delta = raised(spark, d)
    return rounded(detect_delta(apply_update(parts, delta, ["p_partkey"], ["p_size", "p_retailprice"]), parts, ["p_partkey"], ["p_size", "p_retailprice"]), "p_retailprice")


@query("SELECT c_custkey, 'MACHINERY' AS c_mktsegment FROM customer WHERE c_custkey % 5 = 0 AND c_mktsegment <> 'MACHINERY'")
def delta_detect_enum(spark: SparkSession, d: str) -> DataFrame:
    u = customer_update(spark, d)
    return detect_delta(u.applied(), u.table, ["c_custkey"], ["c_mktsegment"])


# --- surroundings ---------------------------------------------------------------------------


@query("""SELECT e.event_id, e.user_id, p.value AS last_value FROM (SELECT * FROM events WHERE event_id % 2 = 0) e
    ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_id % 2 = 1 GROUP BY user_id, ts) p ON e.user_id = p.user_id AND e.ts >= p.ts""")  # fmt: skip
def as_of_events(spark: SparkSession, d: str) -> DataFrame:
    """Even events with the last value of an odd event of the same user."""
    events = table(spark, d, "events")
    odd = events.where("event_id % 2 = 1").groupBy("user_id", F.col("ts").alias("seen")).agg(F.max("value").alias("last_value"))
    return as_of_join(events.where("event_id % 2 = 0").select("event_id", "user_id", "ts"), odd, "user_id", "ts", "seen", "last_value").drop("ts")


@query("""WITH r AS (SELECT s_suppkey, s_acctbal AS lo, s_acctbal + 50 AS hi FROM supplier)
    SELECT c_custkey, s_suppkey FROM customer JOIN r ON c_acctbal >= lo AND c_acctbal < hi""")  # fmt: skip
def range_join_balance(spark: SparkSession, d: str) -> DataFrame:
    ranges = table(spark, d, "supplier").select("s_suppkey", F.col("s_acctbal").alias("lo"), (F.col("s_acctbal") + 50).alias("hi"))
    return range_join(table(spark, d, "customer"), ranges, "c_acctbal", "lo", "hi", 50.0).select("c_custkey", "s_suppkey")


@query("""SELECT o_custkey, o_orderkey, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rank FROM orders) WHERE rank <= 3""")
def top_orders(spark: SparkSession, d: str) -> DataFrame:
    return top_per_group(table(spark, d, "orders"), ["o_custkey"], [F.desc("o_totalprice"), "o_orderkey"], 3).select("o_custkey", "o_orderkey", "rank")

