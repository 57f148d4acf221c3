"""Every method, variant, baseline and measure as a query (spark, sf_dir) -> DataFrame, with the SQL that must give the same rows.

Doubles are rounded to six digits on both sides, as sums may run in any order.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import budget as bounds
from ..plans import attributes, cover, index, metrics, noindex, sampling, workload
from ..sources import mappings, store
from ..sources.mappings import EVENTS
from . import sql
from .fixtures import CHOSEN, FINE, GRANULARITIES, GRID, GUARDED, INDEX, LIMITED, MANY, PACKED, PLAIN, RATIO, REPS, SEED, SEGMENTS, TIMEQUAD, Setting

QUERIES: dict = {}
SQL: dict[str, str] = {}


def rounded(df: DataFrame) -> DataFrame:
    return df.select(*((F.round(c, 6) + 0.0).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes))  # + 0.0: no negative zero


def case(name: str, text: str | None = None):
    def add(f):
        QUERIES[name] = lambda spark, sf_dir: rounded(f(spark, sf_dir))
        if text:
            SQL[name] = text.replace(", 6) AS ", ", 6) + 0.0 AS ")
        return f

    return add


def on(name: str, text: str | None = None, specs=PLAIN, **how):
    """A query of the common setting, or of another mapping and index."""
    def add(f):
        case(name, text)(lambda spark, sf_dir: f(Setting(spark, sf_dir, specs, **how)))
        return f

    return add


def r(*names: str) -> str:
    return ", ".join(f"round({n}, 6) AS {n.split('.')[-1]}" for n in names)


# ---- model ----

for _m in sql.SOURCES:
    case(f"points_{_m}", f"SELECT traj_id, {r('x', 'y')}, t_us, {r('w')} FROM ({sql.SOURCES[_m][0]})")(
        lambda spark, sf_dir, f=mappings.MAPPINGS[_m][0]: f(spark, sf_dir).select("traj_id", "x", "y", "t_us", "w")
    )
for _m in ("user_events", "customer_items"):
    case(f"attrs_{_m}", f"WITH pts AS ({sql.SOURCES[_m][0]}), {sql.attrs()} SELECT traj_id, n_points, {r('duration_s', 'span_area', 'per_hour', 'length', 'mean_speed', 'total_w')} FROM attrs")(
        lambda spark, sf_dir, f=mappings.MAPPINGS[_m][0]: attributes.trajectory_attributes(f(spark, sf_dir))
    )
for _n, _c, _lo, _hi in (("points", "n_points", 30, 110), ("duration", "duration_s", 2_000_000, 2_600_000), ("length", "length", 0, 6000), ("speed", "mean_speed", 0, 10)):
    case(
        f"attr_hist_{_n}",
        f"WITH pts AS ({sql.SOURCES['user_events'][0]}), {sql.attrs()} SELECT CASE WHEN v < {_lo} THEN 0 WHEN v >= {_hi} THEN 21 ELSE CAST(floor((v - {_lo}) / ({_hi} - {_lo}) * 20) AS BIGINT) + 1 END AS bin, count(*) AS n_traj "
        f"FROM (SELECT {_c}::DOUBLE AS v FROM attrs) GROUP BY ALL",
    )(lambda spark, sf_dir, c=_c, lo=_lo, hi=_hi: attributes.attribute_histogram(Setting(spark, sf_dir).attrs.withColumn(c, F.col(c).cast("double")), c, 20, float(lo), float(hi)))

# ---- index ----

BOX = "n_points, n_traj, x_lo, x_hi, y_lo, y_hi, t_lo, t_hi"
PTS = f"WITH pts AS ({sql.SOURCES['user_events'][0]})"


@on("grid_catalog", f"{PTS}, {sql.grid()} SELECT leaf_no, {BOX} FROM gcatalog")
def _(s):
    return GRID.build(s.points, EVENTS).catalog


@on("quad_cells", f"{PTS}, {sql.quad()} SELECT ix, iy, d::INTEGER AS d FROM quad")
def _(s):
    p = index.cells(s.points, EVENTS, INDEX.depth)
    return index.quad_leaves(p.groupBy("ix", "iy").agg(F.count("*").alias("n")), INDEX.depth, INDEX.cell_cap, []).select("ix", "iy", "d")


@on("quadtime_catalog", f"{PTS}, {sql.quad()} SELECT leaf_no, d::INTEGER AS d, px, py, slot, {BOX} FROM catalog")
def _(s):
    return INDEX.build(s.points, EVENTS).catalog


@on("timequad_catalog", f"{PTS}, {sql.quad(TIMEQUAD)} SELECT leaf_no, d::INTEGER AS d, px, py, slot, {BOX} FROM catalog")
def _(s):
    return TIMEQUAD.build(s.points, EVENTS).catalog


@on("packed_catalog", f"{PTS}, {sql.packed()} SELECT leaf_no, {BOX} FROM kcatalog")
def _(s):
    return PACKED.build(s.points, EVENTS).catalog


def _sized(cap):
    return index.QuadTimeIndex(slot_cap=cap)


@on(
    "granularity_sweep",
    PTS + ", " + ",\n".join(sql.quad(_sized(c), p=f"g{c}_") for c in GRANULARITIES) + "".join(f"\n{'UNION ALL ' if k else ''}SELECT {c} AS slot_cap, count(*) AS leaves, round(avg(n_points), 6) AS mean_points FROM g{c}_catalog" for k, c in enumerate(GRANULARITIES)),
)
def _(s):
    out = None
    for c in GRANULARITIES:
        one = _sized(c).build(s.points, EVENTS).catalog.agg(F.lit(c).alias("slot_cap"), F.count("*").alias("leaves"), F.avg("n_points").alias("mean_points"))
        out = one if out is None else out.unionByName(one)
    return out


@on("index_target_leaves")
def _(s):
    """Capacities that give about so many leaves: found by search, so there is no SQL."""
    out = None
    for target in (50, 200):
        i = INDEX.with_leaves(s.points, EVENTS, target)
        one = i.build(s.points, EVENTS).catalog.agg(F.lit(target).alias("target"), F.lit(i.cell_cap).alias("cell_cap"), F.lit(i.slot_cap).alias("slot_cap"), F.count("*").alias("leaves"))
        out = one if out is None else out.unionByName(one)
    return out


PAGES = (134217728, 4096, 100)
RECORD = 32  # bytes of a point's id, user, time and value beside its properties


@case(
    "leaf_bound_capacity",
    f"SELECT event_type, page, record, page // record AS delta FROM (SELECT event_type, min({RECORD} + strlen(props)) AS record FROM events GROUP BY event_type), (VALUES {', '.join(f'({p})' for p in PAGES)}) v(page)",
)
def _(spark, sf_dir):
    """The bound from the page's size and the shortest record of each type of event, where no catalog is at hand."""
    e = mappings.load(spark, sf_dir, "events").groupBy("event_type").agg(F.min(RECORD + F.octet_length("props")).alias("record"))
    return e.withColumn("page", F.explode(F.array(*map(F.lit, PAGES)))).select("event_type", "page", "record", index.leaf_bound(page_bytes=F.col("page"), record_bytes=F.col("record")).alias("delta"))


@on("leaf_bound_observed", f"{PTS}, {sql.quad()} SELECT max(n_traj) AS delta FROM catalog")
def _(s):
    return index.leaf_bound(s.indexed.catalog)


NODES = f"""{PTS}, {sql.quad()}, ns AS (SELECT d, ix >> (6 - d)::BIGINT AS px, iy >> (6 - d)::BIGINT AS py, count(*) AS n_points, sum(w) AS sum_w FROM cel, (SELECT unnest(range(0, 7)) AS d) GROUP BY ALL)"""


@on("node_rollup", f"{NODES} SELECT d::INTEGER AS d, px, py, n_points, {r('sum_w')} FROM ns")
def _(s):
    return index.node_stats(s.indexed, INDEX.depth)


HIER = (0, 21, 3, 50)  # finest cells: ix0, ix1, iy0, iy1
_fit = "(px << (6 - d)) >= 0 AND ((px + 1) << (6 - d)) <= 21 AND (py << (6 - d)) >= 3 AND ((py + 1) << (6 - d)) <= 50"
_par = "d > 0 AND ((px >> 1) << (7 - d)) >= 0 AND (((px >> 1) + 1) << (7 - d)) <= 21 AND ((py >> 1) << (7 - d)) >= 3 AND (((py >> 1) + 1) << (7 - d)) <= 50"


@on("record_count_hierarchical", f"{NODES} SELECT (SELECT count(*) FROM cel WHERE ix < 21 AND iy >= 3 AND iy < 50) AS n_points, count(*) AS nodes_read FROM ns WHERE {_fit} AND NOT ({_par})")
def _(s):
    return index.record_count(index.node_stats(s.indexed, INDEX.depth), INDEX.depth, HIER)


@on("naive_leaf_sum", f"{sql.base()} SELECT qid, sum(n_traj)::BIGINT AS leaf_sum FROM catalog JOIN cover USING (leaf_no) GROUP BY qid")
def _(s):
    return sampling.naive_leaf_sum(s.indexed.catalog, s.cover)


@on("leaf_cover", f"{sql.base()} SELECT qid, leaf_no, whole FROM cover")
def _(s):
    return s.cover


@on("boundary_bias", f"{sql.with_values()}, ct AS (SELECT qid, count(DISTINCT traj_id) AS n FROM ipairs GROUP BY qid) SELECT qid, round((truth.n_traj - n) / n::DOUBLE, 6) AS bias FROM truth JOIN ct USING (qid)")
def _(s):
    return metrics.boundary_bias(s.truth, sampling.exact(s.indexed, s.queries, s.cover, s.maps, "clip"))


# ---- postings ----


@on("postings_pairs", f"{PTS}, {sql.quad()} SELECT DISTINCT traj_id, leaf_no FROM lp")
def _(s):
    return s.indexed.members.select("traj_id", "leaf_no")


@on("postings_array", f"{PTS}, {sql.quad()} SELECT traj_id, string_agg(leaf_no::VARCHAR, ',' ORDER BY leaf_no) AS leaves FROM (SELECT DISTINCT traj_id, leaf_no FROM lp) GROUP BY traj_id")
def _(s):
    a = cover.postings_array(s.indexed.members)
    return a.select("traj_id", F.array_join(F.transform("leaves", lambda x: x.cast("string")), ",").alias("leaves"))


@on("postings_bitmap_counts", f"{PTS}, {sql.quad()} SELECT traj_id, count(DISTINCT leaf_no) AS leaves FROM lp GROUP BY traj_id")
def _(s):
    return cover.postings_bitmap(s.indexed.members).groupBy("traj_id").agg(F.sum(F.bitmap_count("bits")).alias("leaves"))


@on("visits_k", f"{sql.with_values()} SELECT qid, traj_id, k FROM kk")
def _(s):
    return cover.visits(cover.pairs(s.indexed, s.queries, s.cover))


@on("visits_k_array", f"{sql.with_values()} SELECT qid, traj_id, k FROM kk")
def _(s):
    return cover.array_visits(cover.postings_array(s.indexed.members), s.cover)


@on("visits_k_lookup", f"{sql.with_values()} SELECT qid, traj_id, k FROM kk WHERE traj_id IN (SELECT traj_id FROM cpairs JOIN dr USING (qid, leaf_no))")
def _(s):
    """k looked up in the stored postings for the trajectories that the drawn leaves hold."""
    reads = sampling.placed(s.draws, s.indexed)
    touched = store.read_leaves(s.spark, s.indexed.path, reads).select("traj_id").distinct()
    return cover.visits(store.read_postings(s.spark, s.indexed.path, touched, sampling.most_touched(reads)).join(s.cover.select("qid", "leaf_no"), "leaf_no"))


@on("inclusion_probability", f"{sql.with_values()} SELECT qid, traj_id, round(k / n::DOUBLE, 6) AS p FROM kk JOIN nn USING (qid)")
def _(s):
    return sampling.inclusion_probability(cover.visits(cover.pairs(s.indexed, s.queries, s.cover)), s.n)


@on("pairs_conservation", f"{sql.with_values()} SELECT qid, (SELECT sum(k) FROM kk WHERE kk.qid = nn.qid)::BIGINT AS sum_k, (SELECT sum(g) FROM fv WHERE fv.qid = nn.qid)::BIGINT AS sum_g FROM nn")
def _(s):
    k = cover.visits(cover.pairs(s.indexed, s.queries, s.cover)).groupBy("qid").agg(F.sum("k").alias("sum_k"))
    return k.join(s.values.groupBy("qid").agg(F.sum("g").alias("sum_g")), "qid")


# ---- exact ----

TOTALS = f"qid, n_traj, {r('total', 'mean')}"


@on("exact_cover_count", f"{sql.with_values()} SELECT qid, n_traj FROM truth")
def _(s):
    return s.truth.select("qid", "n_traj")


@on("exact_clip_count", f"{sql.with_values(PLAIN, pairs='ipairs')} SELECT qid, n_traj FROM truth")
def _(s):
    return sampling.exact(s.indexed, s.queries, s.cover, s.maps, "clip").select("qid", "n_traj")


@on("exact_scan_count", f"{sql.with_values(PLAIN, pairs='ipairs')} SELECT {TOTALS} FROM truth")
def _(s):
    return sampling.exact_scan(s.points, s.queries, s.maps)


@on("exact_postings_count", f"{sql.with_values()} SELECT qid, n_traj FROM truth")
def _(s):
    return sampling.exact_from_postings(s.indexed.members, s.cover)


@on("exact_attr_count", f"{sql.with_values(LIMITED)} SELECT qid, n_traj FROM truth", LIMITED)
def _(s):
    return s.truth.select("qid", "n_traj")


@on("exact_sum_length", f"{sql.with_values(LIMITED)} SELECT qid, {r('total')} FROM truth", LIMITED)
def _(s):
    return s.truth.select("qid", "total")


@on("exact_avg_length", f"{sql.with_values(LIMITED)} SELECT qid, {r('mean')} FROM truth", LIMITED)
def _(s):
    return s.truth.select("qid", "mean")


@on("leaf_identity_count", f"{sql.with_values(LIMITED)} SELECT qid, n_traj::DOUBLE AS n_traj FROM truth", LIMITED)
def _(s):
    return sampling.leaf_identity(s.values).select("qid", "n_traj")


@on("leaf_identity_sum", f"{sql.with_values(LIMITED)} SELECT qid, {r('total')} FROM truth", LIMITED)
def _(s):
    return sampling.leaf_identity(s.values).select("qid", "total")


@on("exact_concurrent_shared", f"{sql.with_values(LIMITED)} SELECT {TOTALS} FROM truth", LIMITED)
def _(s):
    return s.truth  # one pass over the union of covered leaves


@on("exact_concurrent_separate", f"{sql.with_values(LIMITED)} SELECT {TOTALS} FROM truth", LIMITED)
def _(s):
    out = None
    for q in LIMITED:
        own = cover.queries_df(s.spark, [q])
        one = sampling.exact(s.indexed, own, cover.covered(s.indexed.catalog, own), s.maps)
        out = one if out is None else out.unionByName(one)
    return out


# ---- single leaf sampling ----

EST = f"qid, rep, n, budget, leaves_read, {r('n_traj', 'total', 'mean')}"


def _single(s, **how):
    return sampling.estimate(s.indexed, s.queries, s.cover, s.maps, s.budgets, SEED, REPS, **how)


@on("sls_draws", f"{sql.with_values()} SELECT qid, rep, t, leaf_no FROM dr")
def _(s):
    return s.draws


@on("sls_leaf_values", f"{sql.with_values()} SELECT DISTINCT qid, leaf_no, {r('f', 'h')}, g FROM fv JOIN dr USING (qid, leaf_no)")
def _(s):
    return sampling.leaf_values(s.indexed, s.queries, s.cover, s.maps, s.draws)


@on("sls_count", f"{sql.with_values()} SELECT {EST} FROM est")
def _(s):
    return _single(s)


@on("sls_count_stored", f"{sql.with_values()} SELECT {EST} FROM est")
def _(s):
    return _single(s)  # reads the drawn leaves of the store


@on("sls_count_unstored", f"{sql.with_values()} SELECT {EST} FROM est")
def _(s):
    return sampling.estimate(s.loose, s.queries, s.cover, s.maps, s.budgets, SEED, REPS)


ITEM_VALUES = sql.with_values(CHOSEN, mapping="customer_items", index=SEGMENTS)


@on("exact_members_count", f"{ITEM_VALUES} SELECT qid, n_traj FROM truth", CHOSEN, mapping="customer_items", index=SEGMENTS)
def _(s):
    return s.truth.select("qid", "n_traj")


@on("sls_count_members", f"{ITEM_VALUES} SELECT {EST} FROM est", CHOSEN, mapping="customer_items", index=SEGMENTS)
def _(s):
    return _single(s)


@on("sls_count_attr", f"{sql.with_values(LIMITED)} SELECT qid, rep, {r('n_traj')} FROM est", LIMITED)
def _(s):
    return _single(s).select("qid", "rep", "n_traj")


@on("sls_sum", f"{sql.with_values(LIMITED)} SELECT qid, rep, {r('total')} FROM est", LIMITED)
def _(s):
    return _single(s).select("qid", "rep", "total")


@on("sls_avg", f"{sql.with_values(LIMITED)} SELECT qid, rep, {r('mean')} FROM est", LIMITED)
def _(s):
    return _single(s).select("qid", "rep", "mean")


@on("sls_clip", f"{sql.with_values(PLAIN, pairs='ipairs')} SELECT qid, rep, {r('n_traj')} FROM est")
def _(s):
    return _single(s, boundary="clip").select("qid", "rep", "n_traj")


_ratios = ", ".join(f"({x})" for x in workload.RATIOS)
FULL_DRAWS, MANY_DRAWS = sql.sweep(), sql.sweep(MANY)


def _sweep(s, reps=REPS):
    most = s.n.withColumn("budget", sampling.per_mille(F.col("n"), workload.RATIOS[-1]))
    return sampling.sweep(sampling.draw_leaves(s.cover, most, SEED, reps), s.values, s.n, list(workload.RATIOS))


@on("sls_sweep", f"{sql.with_values(PLAIN, FULL_DRAWS)} SELECT qid, rep, ratio, budget, {r('n_traj')} FROM sw")
def _(s):
    return _sweep(s)


@on("sls_distinct_leaves", f"{sql.with_values()} SELECT qid, rep, count(*) AS draws, count(DISTINCT leaf_no) AS leaves FROM dr GROUP BY ALL")
def _(s):
    return s.draws.groupBy("qid", "rep").agg(F.count("*").alias("draws"), F.countDistinct("leaf_no").alias("leaves"))


WOR = f"""wr AS (SELECT * FROM (SELECT qid, rep, leaf_no, row_number() OVER (PARTITION BY qid, rep ORDER BY {sql.U.format(f"'{SEED}:' || qid || ':' || rep || ':' || leaf_no")}, leaf_no) AS t
  FROM cover, (SELECT unnest(range(1, {REPS + 1})) AS rep)) JOIN bud USING (qid) WHERE t <= budget)"""


@on("sls_without_replacement", f"{sql.with_values(PLAIN, WOR)} SELECT qid, rep, round(n / budget::DOUBLE * sum(coalesce(f, 0.0)), 6) AS n_traj FROM wr LEFT JOIN fv USING (qid, leaf_no) GROUP BY qid, rep, n, budget")
def _(s):
    return _single(s, replacement=False).select("qid", "rep", "n_traj")


@on(
    "sls_grouped",
    f"{sql.with_values()}, gf AS (SELECT qid, leaf_no, n_points // 20 AS grp, sum(1.0 / k) AS f FROM cpairs JOIN kk USING (qid, traj_id) JOIN mt USING (qid, traj_id) GROUP BY ALL) "
    "SELECT qid, rep, grp, round(n / budget::DOUBLE * sum(f), 6) AS n_traj FROM dr JOIN gf USING (qid, leaf_no) JOIN bud USING (qid) GROUP BY qid, rep, grp, n, budget",
)
def _(s):
    return sampling.grouped(s.draws, s.indexed, s.queries, s.cover, s.maps, s.budgets, F.floor(F.element_at("attrs", "n_points") / 20).cast("long"))


STEPS = [5, 10, 20, 40]


@on(
    "sls_progressive",
    f"{sql.with_values(PLAIN, FULL_DRAWS)}, pb(budget) AS (VALUES (5), (10), (20), (40)) SELECT qid, rep, budget, round(n * avg(coalesce(f, 0.0)), 6) AS n_traj, "
    "round(1.959963984540054 * n * sqrt(var_pop(coalesce(f, 0.0)) / budget), 6) AS half_width FROM fd LEFT JOIN fv USING (qid, leaf_no) JOIN nn USING (qid), pb WHERE t <= budget GROUP BY qid, rep, n, budget",
)
def _(s):
    most = s.n.withColumn("budget", sampling.per_mille(F.col("n"), 256))
    return sampling.progressive(sampling.draw_leaves(s.cover, most, SEED, REPS), s.values, s.n, STEPS)


@on(
    "sls_early_stop",
    f"{sql.with_values(PLAIN, FULL_DRAWS)}, pb(budget) AS (VALUES (5), (10), (20), (40)), pr AS (SELECT qid, rep, budget, n * avg(coalesce(f, 0.0)) AS n_traj, "
    "1.959963984540054 * n * sqrt(var_pop(coalesce(f, 0.0)) / budget) AS half_width FROM fd LEFT JOIN fv USING (qid, leaf_no) JOIN nn USING (qid), pb WHERE t <= budget GROUP BY qid, rep, n, budget), "
    "po AS (SELECT *, half_width <= 3.0 AS reached, row_number() OVER (PARTITION BY qid, rep ORDER BY half_width > 3.0, CASE WHEN half_width <= 3.0 THEN budget ELSE -budget END) AS turn FROM pr) "
    f"SELECT qid, rep, budget, {r('n_traj', 'half_width')}, reached FROM po WHERE turn = 1",
)
def _(s):
    most = s.n.withColumn("budget", sampling.per_mille(F.col("n"), 256))
    return sampling.stop_early(sampling.progressive(sampling.draw_leaves(s.cover, most, SEED, REPS), s.values, s.n, STEPS), 3.0)


@on("route_plan", f"{sql.base()} SELECT qid, n, budget, CASE WHEN n < 40 OR budget >= n THEN 'exact' ELSE 'sample' END AS plan FROM bud")
def _(s):
    return sampling.route(s.budgets, 40)


# ---- budgets ----

ALPHAS = (0.01, 0.05, 0.2)
OF_GRID = ",\n".join([PTS, sql.attrs(), sql.grid(), sql.query_rows(), sql.covers("gcatalog", "gp")])
GRIDDED = OF_GRID + (
    ", g AS (SELECT n, delta, eps, alpha FROM (SELECT qid, count(*) AS n, max(n_traj) AS delta, sum(n_traj) / 8.0::DOUBLE AS eps FROM cover JOIN gcatalog USING (leaf_no) GROUP BY qid), "
    f"(VALUES {', '.join(f'({a})' for a in ALPHAS)}) a(alpha)) "
)


def _grid(s):
    """Leaves, leaf bound and wanted error (an eighth of the leaves' counts) of the queries on the grid of the points, with each alpha."""
    catalog = GRID.build(s.points, EVENTS).catalog
    g = cover.covered(catalog, s.queries).join(catalog.select("leaf_no", "n_traj"), "leaf_no").groupBy("qid").agg(F.count("*").alias("n"), F.max("n_traj").alias("delta"), (F.sum("n_traj") / 8.0).alias("eps"))
    return g.select("n", "delta", "eps", F.explode(F.array(*map(F.lit, ALPHAS))).alias("alpha"))


KEYS = "n, delta, eps::DOUBLE AS eps, alpha::DOUBLE AS alpha"


@on("budget_required", GRIDDED + f"SELECT {KEYS}, greatest(1, ceil(ln(2 / alpha::DOUBLE) * pow(delta * n, 2) / (2 * eps::DOUBLE * eps::DOUBLE)))::BIGINT AS budget FROM g")
def _(s):
    return _grid(s).withColumn("budget", bounds.required_budget_column(F.col("n"), F.col("delta"), F.col("eps"), F.col("alpha")))


@on("budget_tail_bound", GRIDDED + f"SELECT {KEYS}, round(least(1.0, 2 * exp(-2 * 50 * pow(eps::DOUBLE / (n * delta), 2))), 6) AS bound FROM g")
def _(s):
    return _grid(s).withColumn("bound", bounds.tail_bound_column(F.col("n"), F.col("delta"), F.lit(50), F.col("eps")))


@on("budget_error_bound", GRIDDED + f"SELECT {KEYS}, round(delta * n * sqrt(ln(2 / alpha::DOUBLE) / (2 * 50)), 6) AS half_width FROM g")
def _(s):
    return _grid(s).withColumn("half_width", bounds.error_bound_column(F.col("n"), F.col("delta"), F.lit(50), F.col("alpha")))


@on("budget_scaling", GRIDDED + "SELECT n, delta, eps::DOUBLE AS eps, alpha::DOUBLE AS alpha, round(b2 / b, 6) AS by_n, round(b3 / b, 6) AS by_delta FROM (SELECT *, ln(2 / alpha::DOUBLE) * pow(delta * n, 2) / (2 * eps::DOUBLE * eps::DOUBLE) AS b, "
    "ln(2 / alpha::DOUBLE) * pow(delta * 2 * n, 2) / (2 * eps::DOUBLE * eps::DOUBLE) AS b2, ln(2 / alpha::DOUBLE) * pow(3 * delta * n, 2) / (2 * eps::DOUBLE * eps::DOUBLE) AS b3 FROM g)")
def _(s):
    """Budgets grow with the square of the leaves and of the leaf bound (before rounding up)."""
    b = lambda n, d: bounds.exact_budget_column(F.col("n") * n, F.col("delta") * d, F.col("eps"), F.col("alpha"))
    return _grid(s).select("n", "delta", "eps", "alpha", (b(2, 1) / b(1, 1)).alias("by_n"), (b(1, 3) / b(1, 1)).alias("by_delta"))


@on("budget_confidence", GRIDDED + f"SELECT {KEYS}, round(1 - least(1.0, 2 * exp(-2 * 50 * pow(eps::DOUBLE / (n * delta), 2))), 6) AS level FROM g")
def _(s):
    return _grid(s).withColumn("level", 1 - bounds.tail_bound_column(F.col("n"), F.col("delta"), F.lit(50), F.col("eps")))


# ---- shared stratified sampling ----


@on("strata_signatures", f"{sql.base()}, sg AS (SELECT leaf_no, string_agg(qid::VARCHAR, ',' ORDER BY qid) AS sig FROM cover GROUP BY leaf_no) SELECT sig, count(*) AS m FROM sg GROUP BY sig")
def _(s):
    return sampling.strata(s.signed).select("sig", "m")


TWO = PLAIN[0:3:2]


@on("strata_two_queries", f"{sql.base(TWO)}, sg AS (SELECT leaf_no, string_agg(qid::VARCHAR, ',' ORDER BY qid) AS sig FROM cover GROUP BY leaf_no) SELECT sig, count(*) AS m FROM sg GROUP BY sig", TWO)
def _(s):
    return sampling.strata(s.signed).select("sig", "m")


for _rounding, _text in (("ceil", "(budget * m + n - 1) // n"), ("nearest", "(2 * budget * m + n) // (2 * n)"), ("floor", "(budget * m) // n")):
    on(f"alloc_{_rounding}", f"{sql.base(PLAIN, sql.shared(_text))} SELECT sig, qid, m, n, budget, share, drawn FROM al")(
        lambda s, how=_rounding: sampling.allocate(sampling.strata(s.signed), s.budgets, how).select("sig", "qid", "m", "n", "budget", "share", "drawn")
    )


@on("ssls_draws", f"{sql.base(PLAIN, sql.shared())} SELECT sig, rep, t, leaf_no FROM sdr")
def _(s):
    return s.strata_draws


@on(
    "two_query_shares",
    ",\n".join([PTS, sql.attrs(), sql.grid(), sql.query_rows(TWO), sql.covers("gcatalog", "gp", "SELECT qid, n, 28 AS budget FROM nn"), sql.shared()]) + " SELECT sig, max(share)::BIGINT AS drawn FROM al GROUP BY sig",
    TWO,
)
def _(s):
    """Two queries of equal budgets on the grid of the points: each stratum's draws serve both."""
    c = cover.covered(GRID.build(s.points, EVENTS).catalog, s.queries)
    b = cover.sizes(c).withColumn("budget", F.lit(28).cast("long"))
    return sampling.allocate(sampling.strata(sampling.signatures(c)), b).select("sig", "drawn").distinct()


def _shared(s, **how):
    return sampling.estimate_shared(s.indexed, s.queries, s.cover, s.maps, s.budgets, SEED, REPS, **how)


SHARED = sql.with_values(PLAIN, sql.shared(), sql.shared_estimates())
SHARED_LIMITED = sql.with_values(LIMITED, sql.shared(), sql.shared_estimates())


@on("ssls_count_exact_weights", f"{SHARED} SELECT qid, rep, draws_used, {r('n_traj')} FROM sest")
def _(s):
    return _shared(s).select("qid", "rep", "draws_used", "n_traj")


@on("ssls_count_stored", f"{SHARED} SELECT qid, rep, draws_used, {r('n_traj')} FROM sest")
def _(s):
    return _shared(s).select("qid", "rep", "draws_used", "n_traj")  # reads the drawn leaves of the store


@on("ssls_count_unstored", f"{SHARED} SELECT qid, rep, draws_used, {r('n_traj')} FROM sest")
def _(s):
    return sampling.estimate_shared(s.loose, s.queries, s.cover, s.maps, s.budgets, SEED, REPS).select("qid", "rep", "draws_used", "n_traj")


@on("isls_count_stored", f"{sql.with_values(LIMITED)} SELECT {EST} FROM est", LIMITED)
def _(s):
    return _single(s)


@on("ssls_count_printed_weights", f"{sql.with_values(PLAIN, sql.shared(), sql.shared_estimates('n / budget::DOUBLE'))} SELECT qid, rep, {r('n_traj')} FROM sest")
def _(s):
    return _shared(s, weights="printed").select("qid", "rep", "n_traj")


@on("ssls_sum", f"{SHARED_LIMITED} SELECT qid, rep, {r('total')} FROM sest", LIMITED)
def _(s):
    return _shared(s).select("qid", "rep", "total")


@on("ssls_avg", f"{SHARED_LIMITED} SELECT qid, rep, round(total / nullif(n_traj, 0), 6) AS mean FROM sest", LIMITED)
def _(s):
    return _shared(s).select("qid", "rep", "mean")


@on("isls_count", f"{sql.with_values(LIMITED)} SELECT {EST} FROM est", LIMITED)
def _(s):
    return _single(s)


@on("budget_saving", f"{sql.base(PLAIN, sql.shared())} SELECT (SELECT sum(budget) FROM bud)::BIGINT AS isls_draws, (SELECT sum(drawn) FROM (SELECT DISTINCT sig, drawn FROM al))::BIGINT AS ssls_draws, (SELECT sum(share) FROM al)::BIGINT AS read_draws")
def _(s):
    return sampling.budget_saving(s.allocation, s.budgets)


@on(
    "budget_saving_grid",
    ",\n".join([sql.base(), f"rat(ratio) AS (VALUES {_ratios})", "sg AS (SELECT leaf_no, string_agg(qid::VARCHAR, ',' ORDER BY qid) AS sig FROM cover GROUP BY leaf_no)", "sm AS (SELECT sig, count(*) AS m FROM sg GROUP BY sig)",
        "bg AS (SELECT ratio, qid, n, greatest(1, (n * ratio + 500) // 1000) AS budget FROM nn, rat)",
        "al AS (SELECT ratio, sig, (budget * m + n - 1) // n AS share FROM (SELECT sig, m, CAST(unnest(string_split(sig, ',')) AS INTEGER) AS qid FROM sm) JOIN bg USING (qid))"])
    + " SELECT ratio, isls_draws, ssls_draws FROM (SELECT ratio, sum(budget)::BIGINT AS isls_draws FROM bg GROUP BY ratio) JOIN (SELECT ratio, sum(d)::BIGINT AS ssls_draws FROM (SELECT ratio, sig, max(share) AS d FROM al GROUP BY ALL) GROUP BY ratio) USING (ratio)",
)
def _(s):
    out = None
    for x in workload.RATIOS:
        b = s.n.withColumn("budget", sampling.per_mille(F.col("n"), x))
        one = sampling.budget_saving(sampling.allocate(sampling.strata(s.signed), b), b).select(F.lit(x).alias("ratio"), "isls_draws", "ssls_draws")
        out = one if out is None else out.unionByName(one)
    return out


VARIANCE = """vp AS (SELECT c.qid, sig, count(*) AS m, sum(coalesce(f, 0.0)) AS s1, sum(coalesce(f, 0.0) * coalesce(f, 0.0)) AS s2 FROM cover c JOIN sg USING (leaf_no) LEFT JOIN fv ON c.qid = fv.qid AND c.leaf_no = fv.leaf_no GROUP BY ALL),
vq AS (SELECT qid, n, budget, sum(s1) AS t1, sum(s2) AS t2, sum(s2 - s1 * s1 / m) AS within FROM vp JOIN bud USING (qid) GROUP BY ALL),
va AS (SELECT qid, n / budget::DOUBLE * (t2 - t1 * t1 / n) AS var_single, n / budget::DOUBLE * within AS var_shared FROM vq)"""


@on("variance_theory", f"{sql.with_values(PLAIN, sql.shared(), VARIANCE)} SELECT qid, {r('var_single', 'var_shared')}, round(var_single - var_shared, 6) AS gap FROM va")
def _(s):
    return sampling.theoretical_variance(s.values, s.cover, s.signed, s.budgets)


ANSWER = (
    ", plans AS (SELECT qid, n, budget, CASE WHEN budget >= n THEN 'exact' ELSE 'sample' END AS plan FROM bud) SELECT qid, coalesce(plan, 'exact') AS plan, coalesce(n, 0)::BIGINT AS n, coalesce(budget, 0)::BIGINT AS budget, "
    "round(coalesce(CASE WHEN plan = 'sample' THEN sest.n_traj ELSE truth.n_traj END, 0.0), 6) AS n_traj FROM goal LEFT JOIN plans USING (qid) LEFT JOIN truth USING (qid) LEFT JOIN sest USING (qid)"
)


def _guarded(specs, **how) -> str:
    """Only the queries that are to be sampled make strata."""
    strata = sql.shared(reps=1).replace("FROM cover GROUP BY leaf_no)", "FROM cover JOIN bud USING (qid) WHERE budget < n GROUP BY leaf_no)", 1)
    return sql.with_values(specs, strata, sql.shared_estimates(), budget=sql.GOAL, **how) + ANSWER


@on("answer_with_guarantee", _guarded(GUARDED, mapping="order_items", index=FINE), GUARDED, mapping="order_items", index=FINE)
def _(s):
    return sampling.answer(s.indexed, s.queries, s.cover, s.maps, SEED)


WISHES = [replace(q, eps=20.0, alpha=0.05) for q in LIMITED]


@on("answer_exact_routes", _guarded(WISHES), WISHES)
def _(s):
    return sampling.answer(s.loose, s.queries, s.cover, s.maps, SEED)


@on("point_totals", f"{sql.base()} SELECT qid, count(*) AS n_points, round(sum(w), 6) AS total_w, round(avg(w), 6) AS mean_w FROM inpts GROUP BY qid")
def _(s):
    return sampling.point_totals(s.points, s.queries)


# ---- measures ----


@on("relative_error", f"{sql.with_values(PLAIN, FULL_DRAWS)} SELECT qid, rep, ratio, budget, {r('err')} FROM er")
def _(s):
    return metrics.relative_error(_sweep(s), s.truth).select("qid", "rep", "ratio", "budget", "err")


@on("nmse_single", f"{sql.with_values(PLAIN, MANY_DRAWS)} SELECT qid, ratio, round(sqrt(avg(err * err)), 6) AS nmse FROM er GROUP BY qid, ratio")
def _(s):
    return metrics.nmse(metrics.relative_error(_sweep(s, MANY), s.truth), ["ratio"])


def _shared_errors(s):
    return metrics.relative_error(sampling.shared_sweep(s.signed, s.n, s.values, list(workload.RATIOS), SEED, MANY), s.truth)


SHARED_GRID = sql.with_values(PLAIN, sql.shared(), sql.shared_sweep())


@on("nmse_shared_grid", f"{SHARED_GRID} SELECT qid, ratio, round(sqrt(avg(err * err)), 6) AS nmse FROM ger GROUP BY qid, ratio")
def _(s):
    return metrics.nmse(_shared_errors(s), ["ratio"])


@on("nmse_shared", f"{SHARED_GRID} SELECT qid, round(sqrt(avg(err * err)), 6) AS nmse FROM ger WHERE ratio = 16 GROUP BY qid")
def _(s):
    return metrics.nmse(_shared_errors(s).filter("ratio = 16"), [])


@on("box_summary", sql.with_values(PLAIN, MANY_DRAWS) + sql.box("er"))
def _(s):
    return metrics.box_summary(metrics.relative_error(_sweep(s, MANY), s.truth), ["ratio"])


@on("box_summary_shared", SHARED_GRID + sql.box("ger"))
def _(s):
    return metrics.box_summary(_shared_errors(s), ["ratio"])


@case(
    "nmse_by_granularity",
    "\nUNION ALL ".join(
        f"SELECT {c} AS slot_cap, * FROM ({sql.with_values(PLAIN, MANY_DRAWS, index=_sized(c))} SELECT qid, n, ratio, round(sqrt(avg(err * err)), 6) AS nmse FROM er JOIN nn USING (qid) GROUP BY qid, n, ratio)" for c in GRANULARITIES
    ),
)
def _(spark, sf_dir):
    out = None
    for c in GRANULARITIES:  # one after the other: a plan of all three sends the tables of each to the driver at once
        s = Setting(spark, sf_dir, index=_sized(c))
        one = metrics.nmse(metrics.relative_error(_sweep(s, MANY), s.truth), ["ratio"]).join(F.broadcast(s.n), "qid").select(F.lit(c).alias("slot_cap"), "qid", "n", "ratio", "nmse")
        with store.nothing_sent(spark):
            one = store.settled(one).frame  # a row for each query and ratio
        out = one if out is None else out.unionByName(one)
    return out


MANY_VALUES = sql.with_values(reps=MANY)


def _many(s):
    return sampling.estimates(sampling.draw_leaves(s.cover, s.budgets, SEED, MANY), s.values, s.budgets)


@on("coverage_hoeffding", f"{MANY_VALUES}, dl AS (SELECT max(n_traj) AS delta FROM catalog) SELECT qid, round(avg(CASE WHEN abs(est.n_traj - truth.n_traj) > delta * est.n * sqrt(ln(2 / 0.05::DOUBLE) / (2 * budget)) THEN 1.0 ELSE 0.0 END), 6) AS violations FROM est JOIN truth USING (qid), dl GROUP BY qid")
def _(s):
    d = index.leaf_bound(s.indexed.catalog)
    e = _many(s).crossJoin(F.broadcast(d))  # one row
    return metrics.coverage(e, s.truth, bounds.error_bound_column(F.col("n"), F.col("delta"), F.col("budget"), F.lit(0.05)))


@on("bias_variance", f"{MANY_VALUES} SELECT qid, round(avg(est.n_traj - truth.n_traj), 6) AS bias, round(var_pop(est.n_traj), 6) AS variance FROM est JOIN truth USING (qid) GROUP BY qid")
def _(s):
    return metrics.bias_variance(_many(s), s.truth)


@on(
    "search_cost_logical",
    f"{sql.with_values()}, dl AS (SELECT qid, rep, leaf_no, count(*) AS m FROM dr GROUP BY ALL) SELECT qid, rep, sum(m)::BIGINT AS draws, count(*) AS leaves_read, sum(n_points)::BIGINT AS points_read, round(count(*) / n::DOUBLE, 6) AS share "
    "FROM dl JOIN catalog USING (leaf_no) JOIN nn USING (qid) GROUP BY qid, rep, n",
)
def _(s):
    return metrics.search_cost(s.draws, s.n, s.indexed.catalog)


# ---- without an index ----


@on(
    "row_sample_distinct",
    f"{sql.base()}, rs AS (SELECT qid, traj_id, count(*) AS c FROM inpts WHERE {sql.U.format(f"'{SEED}:' || traj_id || ':' || t_us")} % 1000 < {RATIO} GROUP BY ALL), "
    "ra AS (SELECT qid, sum(c)::BIGINT AS sample, count(*) AS d, count(*) FILTER (c = 1) AS once FROM rs GROUP BY qid) "
    f"SELECT qid, sample, d, round(d / 0.2::DOUBLE, 6) AS linear, round(sqrt(1 / 0.2::DOUBLE) * once + d - once, 6) AS root, round(d / (1 - (1 - 0.2::DOUBLE) * once / sample), 6) AS jackknife FROM ra",
)
def _(s):
    return noindex.row_sample_estimate(s.points, s.queries, RATIO, SEED)


@on("hll_distinct")
def _(s):
    return noindex.hll_estimate(s.points, s.queries)


@on("hll_leaf_union")
def _(s):
    return noindex.merged_sketches(noindex.leaf_sketches(s.indexed.points), s.cover)


@on("index_grid_sls", ",\n".join([PTS, sql.attrs(), sql.grid(), sql.query_rows(), sql.covers("gcatalog", "gp"), sql.values()]) + f" SELECT {EST} FROM est")
def _(s):
    i = GRID.build(s.points, EVENTS)
    c = cover.covered(i.catalog, s.queries)
    b = cover.sizes(c).withColumn("budget", sampling.per_mille(F.col("n"), RATIO))
    return sampling.estimate(i, s.queries, c, s.maps, b, SEED, REPS)
