"""The relational operators around the methods, each as a query over the given tables with its SQL.

Thin on purpose: each is the plain Spark form of an operation that a user of trajectory aggregates needs, at the place where it is used.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scalars import haversine
from ..plans import attributes, cover
from ..queries import sql
from ..queries.fixtures import PLAIN, Setting, day
from ..sources.mappings import load, user_events

QUERIES: dict = {}
SQL: dict[str, str] = {}
HOUR = 3_600_000_000
PTS = f"WITH pts AS ({sql.SOURCES['user_events'][0]})"
LP = f"{PTS}, {sql.quad()}"


def op(name: str, text: str):
    def add(f):
        def run(spark, sf_dir) -> DataFrame:
            df = f(spark, sf_dir)
            return df.select(*((F.round(c, 6) + 0.0).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes))

        QUERIES[f"op_{name}"], SQL[f"op_{name}"] = run, text.replace(", 6) AS ", ", 6) + 0.0 AS ")
        return f

    return add


def r(*names: str) -> str:
    return ", ".join(f"round({n}, 6) AS {n.split('.')[-1]}" for n in names)


def ev(spark, sf_dir, *more):
    return load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value", F.unix_micros(F.col("ts").cast("timestamp")).alias("t_us"), *more)


# ---- scans, filters, projections ----


@op("scan_pruned", f"SELECT user_id, round(value, 6) AS value FROM events WHERE epoch_us(ts) >= {day(10)} AND epoch_us(ts) < {day(12)}")
def _(spark, sf_dir):
    e = load(spark, sf_dir, "events").filter("ts >= timestamp_ntz'2024-01-10' and ts < timestamp_ntz'2024-01-12'")
    return e.select("user_id", "value")


@op("filter_box", f"{PTS} SELECT traj_id, {r('x', 'y')}, t_us FROM pts WHERE x >= 10 AND x < 60 AND y >= 20 AND y < 80 AND t_us >= {day(6)} AND t_us < {day(20)}")
def _(spark, sf_dir):
    s = Setting(spark, sf_dir, PLAIN[:1])
    return cover.inside(s.points, s.queries).select("traj_id", "x", "y", "t_us")


@op("filter_attr_range", f"{PTS}, {sql.attrs()} SELECT traj_id, n_points FROM attrs WHERE n_points BETWEEN 60 AND 75")
def _(spark, sf_dir):
    return Setting(spark, sf_dir).attrs.filter(F.col("n_points").between(60, 75)).select("traj_id", "n_points")


@op("filter_in", "SELECT c_custkey, c_mktsegment FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')")
def _(spark, sf_dir):
    return load(spark, sf_dir, "customer").filter(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).select("c_custkey", "c_mktsegment")


@op("filter_like", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE 'blue%' OR regexp_matches(p_name, 'ring$')")
def _(spark, sf_dir):
    return load(spark, sf_dir, "part").filter(F.col("p_name").like("blue%") | F.col("p_name").rlike("ring$")).select("p_partkey", "p_name")


@op("filter_null", "SELECT event_id FROM events WHERE nullif(event_type, 'view') IS NOT DISTINCT FROM NULL")
def _(spark, sf_dir):
    return ev(spark, sf_dir).filter(F.nullif("event_type", F.lit("view")).eqNullSafe(F.lit(None))).select("event_id")


@op("project_math", f"{PTS} SELECT tie AS event_id, CAST(floor(x / 16) AS BIGINT) AS ix, CAST(floor(ln(x + 1) * 4) AS BIGINT) AS log_bin, "
    "round(2 * 3958.8 * asin(sqrt(least(1.0, pow(sin(radians(y / 10 - 5) / 2), 2) + cos(radians(5.0)) * cos(radians(y / 10)) * pow(sin(radians(x / 10 - 5) / 2), 2)))), 6) AS miles FROM pts")
def _(spark, sf_dir):
    p = user_events(spark, sf_dir)
    return p.select(F.col("tie").alias("event_id"), F.floor(F.col("x") / 16).alias("ix"), F.floor(F.ln(F.col("x") + 1) * 4).alias("log_bin"), haversine(F.lit(5.0), F.lit(5.0), F.col("x") / 10, F.col("y") / 10).alias("miles"))


@op("project_string_date_json", "SELECT event_id, strftime(ts, '%Y-%m-%d') AS day, hour(ts)::INTEGER AS hr, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, substr(md5(event_type), 1, 8) AS tag FROM events")
def _(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    return e.select("event_id", F.date_format("ts", "yyyy-MM-dd").alias("day"), F.hour("ts").alias("hr"), F.get_json_object("props", "$.k").cast("int").alias("k"), F.substring(F.md5("event_type"), 1, 8).alias("tag"))


# ---- joins ----


@op("join_broadcast", "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL")
def _(spark, sf_dir):
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")  # Spark broadcasts it where its size allows
    return load(spark, sf_dir, "orders").join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


for _hint in ("merge", "shuffle_hash"):
    op("join_sort_merge" if _hint == "merge" else "join_shuffle_hash", "SELECT o_custkey, count(*) AS items FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")(
        lambda spark, sf_dir, h=_hint: load(spark, sf_dir, "lineitem").select("l_orderkey").join(load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").hint(h), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_custkey").agg(F.count("*").alias("items"))
    )

_touched = "SELECT o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_extendedprice >= 20000 AND l_extendedprice < 24000"


def _in_box(spark, sf_dir):
    i = load(spark, sf_dir, "lineitem").filter("l_extendedprice >= 20000 and l_extendedprice < 24000").select("l_orderkey")
    return i.join(load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))


@op("join_semi", f"SELECT c_custkey FROM customer WHERE c_custkey IN ({_touched})")
def _(spark, sf_dir):
    return load(spark, sf_dir, "customer").select("c_custkey").join(_in_box(spark, sf_dir), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@op("join_anti", f"SELECT c_custkey FROM customer WHERE c_custkey NOT IN ({_touched})")
def _(spark, sf_dir):
    return load(spark, sf_dir, "customer").select("c_custkey").join(_in_box(spark, sf_dir), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@op("join_left", f"SELECT c_custkey, coalesce(n, 0) AS n FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM ({_touched}) GROUP BY ALL) ON c_custkey = o_custkey")
def _(spark, sf_dir):
    n = _in_box(spark, sf_dir).groupBy("o_custkey").agg(F.count("*").alias("n"))
    return load(spark, sf_dir, "customer").select("c_custkey").join(n, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("n", F.lit(0).cast("long")).alias("n"))


@op("join_full", f"WITH d AS (SELECT event_type, user_id, (epoch_us(ts) - {day(1)}) // (24 * {HOUR}) AS day FROM events), a AS (SELECT day, user_id, count(*) AS views FROM d WHERE event_type = 'view' GROUP BY ALL), "
    "b AS (SELECT day, user_id, count(*) AS buys FROM d WHERE event_type = 'purchase' GROUP BY ALL) SELECT day, user_id, coalesce(views, 0) AS views, coalesce(buys, 0) AS buys FROM a FULL JOIN b USING (day, user_id)")
def _(spark, sf_dir):
    d = ev(spark, sf_dir).withColumn("day", F.expr(f"(t_us - {day(1)}) div {24 * HOUR}"))
    per = lambda kind, name: d.filter(F.col("event_type") == kind).groupBy("day", "user_id").agg(F.count("*").alias(name))
    zero = F.lit(0).cast("long")
    return per("view", "views").join(per("purchase", "buys"), ["day", "user_id"], "full").select("day", "user_id", F.coalesce("views", zero).alias("views"), F.coalesce("buys", zero).alias("buys"))


@op("join_range", f"{sql.base()} SELECT qid, leaf_no FROM cover")
def _(spark, sf_dir):
    return Setting(spark, sf_dir).cover.select("qid", "leaf_no")


SESSIONS = f"""g AS (SELECT user_id, t_us, CASE WHEN t_us - lag(t_us) OVER w <= 6 * {HOUR} THEN 0 ELSE 1 END AS fresh FROM (SELECT user_id, epoch_us(ts) AS t_us FROM events) WINDOW w AS (PARTITION BY user_id ORDER BY t_us)),
h AS (SELECT user_id, t_us, sum(fresh) OVER (PARTITION BY user_id ORDER BY t_us ROWS UNBOUNDED PRECEDING) AS s FROM g), ss AS (SELECT user_id, s, min(t_us) AS from_us, max(t_us) AS to_us, count(*) AS n FROM h GROUP BY ALL)"""


def sessions(spark, sf_dir):
    """Runs of a user's events with no gap above six hours."""
    w = Window.partitionBy("user_id").orderBy("t_us")
    e = ev(spark, sf_dir).select("user_id", "t_us").withColumn("fresh", F.when(F.col("t_us") - F.lag("t_us").over(w) <= 6 * HOUR, 0).otherwise(1))
    e = e.withColumn("s", F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return e.groupBy("user_id", "s").agg(F.min("t_us").alias("from_us"), F.max("t_us").alias("to_us"), F.count("*").alias("n"))


@op("join_interval", f"WITH {SESSIONS}, {sql.query_rows()} SELECT qid, user_id, from_us FROM ss JOIN q ON from_us < t_hi AND to_us >= t_lo")
def _(spark, sf_dir):
    q = cover.queries_df(spark, PLAIN).select("qid", "t_lo", "t_hi")
    return sessions(spark, sf_dir).join(F.broadcast(q), (F.col("from_us") < F.col("t_hi")) & (F.col("to_us") >= F.col("t_lo"))).select("qid", "user_id", "from_us")


@op("join_asof", "WITH e AS (SELECT event_id, user_id, event_type, epoch_us(ts) AS t_us FROM events) SELECT b.event_id, (SELECT arg_max(a.event_id, a.t_us) FROM e a WHERE a.event_type = 'view' AND a.user_id = b.user_id AND a.t_us < b.t_us) AS view_id FROM e b WHERE b.event_type = 'purchase'")
def _(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("t_us").rowsBetween(Window.unboundedPreceding, -1)
    e = ev(spark, sf_dir).filter("event_type in ('view', 'purchase')")
    seen = e.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w))
    return seen.filter("event_type = 'purchase'").select("event_id", "view_id")


@op(
    "join_cross",
    "WITH a AS (SELECT event_type, count(*) AS n_events, round(max(value), 6) AS top FROM events GROUP BY event_type), "
    "b AS (SELECT c_mktsegment, count(*) AS customers FROM customer GROUP BY c_mktsegment) SELECT event_type, n_events, top, c_mktsegment, customers FROM a, b",
)
def _(spark, sf_dir):
    """Every type of event with every segment of customers: both sides are small once they are grouped."""
    a = ev(spark, sf_dir).groupBy("event_type").agg(F.count("*").alias("n_events"), F.max("value").alias("top"))
    b = load(spark, sf_dir, "customer").groupBy("c_mktsegment").agg(F.count("*").alias("customers"))
    return a.crossJoin(F.broadcast(b))


@op("join_lateral", f"{LP}, c AS (SELECT DISTINCT ix, iy FROM cel) SELECT ix, iy, d::INTEGER AS d, ix >> (6 - d)::BIGINT AS px, iy >> (6 - d)::BIGINT AS py FROM c, (SELECT unnest(range(0, 7)) AS d)")
def _(spark, sf_dir):
    s = Setting(spark, sf_dir)
    s.indexed.points.select("ix", "iy").distinct().createOrReplaceTempView("cells_in_use")
    return spark.sql("select ix, iy, d, shiftright(ix, 6 - d) as px, shiftright(iy, 6 - d) as py from cells_in_use, lateral (select explode(sequence(0, 6)) as d)")


# ---- aggregates ----


@op("agg_hash", "SELECT event_type, count(*) AS n, round(sum(value), 2) AS total, round(avg(value), 6) AS mean FROM events GROUP BY ALL")
def _(spark, sf_dir):
    return ev(spark, sf_dir).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total"), F.avg("value").alias("mean"))


@op("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY ALL")
def _(spark, sf_dir):
    return ev(spark, sf_dir).groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


_geo = "SELECT c_custkey, c_mktsegment, r_name FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _placed(spark, sf_dir):
    g = lambda t, *c: load(spark, sf_dir, t).select(*c)
    return (
        g("orders", "o_custkey").join(g("customer", "c_custkey", "c_mktsegment", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(g("nation", "n_nationkey", "n_regionkey"), F.col("c_nationkey") == F.col("n_nationkey")).join(g("region", "r_regionkey", "r_name"), F.col("n_regionkey") == F.col("r_regionkey"))
    )


_agg = "count(*) AS n, count(DISTINCT c_custkey) AS traj"
for _kind in ("cube", "rollup"):
    op(f"agg_{_kind}", f"SELECT r_name, c_mktsegment, {_agg} FROM ({_geo}) GROUP BY {_kind.upper()} (r_name, c_mktsegment)")(
        lambda spark, sf_dir, k=_kind: getattr(_placed(spark, sf_dir), k)("r_name", "c_mktsegment").agg(F.count("*").alias("n"), F.countDistinct("c_custkey").alias("traj"))
    )


@op("agg_grouping_sets", f"SELECT r_name, c_mktsegment, {_agg}, grouping(r_name)::INTEGER AS no_region FROM ({_geo}) GROUP BY GROUPING SETS ((r_name), (c_mktsegment))")
def _(spark, sf_dir):
    g = _placed(spark, sf_dir).groupingSets([["r_name"], ["c_mktsegment"]], "r_name", "c_mktsegment")
    return g.agg(F.count("*").alias("n"), F.countDistinct("c_custkey").alias("traj"), F.grouping("r_name").cast("int").alias("no_region"))


@op("agg_percentile", f"{PTS}, {sql.attrs()} SELECT round(quantile_cont(n_points, 0.25), 6) AS q1, round(quantile_cont(n_points, 0.5), 6) AS med, round(quantile_cont(n_points, 0.75), 6) AS q3 FROM attrs")
def _(spark, sf_dir):
    return Setting(spark, sf_dir).attrs.agg(*(F.percentile("n_points", F.lit(p)).alias(n) for n, p in (("q1", 0.25), ("med", 0.5), ("q3", 0.75))))


@op("agg_max_by", f"{PTS} SELECT traj_id, arg_max(x, t_us) AS x, max(t_us) AS t_us FROM pts GROUP BY traj_id")
def _(spark, sf_dir):
    return user_events(spark, sf_dir).groupBy("traj_id").agg(F.max_by("x", "t_us").alias("x"), F.max("t_us").alias("t_us"))


@op("agg_filter", "SELECT user_id, count(*) FILTER (event_type = 'error') AS errors, round(coalesce(sum(value) FILTER (event_type = 'purchase'), 0), 6) AS spent FROM events GROUP BY ALL")
def _(spark, sf_dir):
    return ev(spark, sf_dir).groupBy("user_id").agg(F.count_if(F.col("event_type") == "error").alias("errors"), F.coalesce(F.sum(F.when(F.col("event_type") == "purchase", F.col("value"))), F.lit(0.0)).alias("spent"))


_types = ("click", "error", "purchase", "signup", "view")


@op("agg_pivot", "SELECT user_id, " + ", ".join(f"nullif(count(*) FILTER (event_type = '{t}'), 0) AS \"{t}\"" for t in _types) + " FROM events GROUP BY ALL")
def _(spark, sf_dir):
    return ev(spark, sf_dir).groupBy("user_id").pivot("event_type", list(_types)).agg(F.count("event_id"))


@op("agg_having", "SELECT user_id, count(*) AS n FROM events GROUP BY ALL HAVING count(*) >= 70")
def _(spark, sf_dir):
    return ev(spark, sf_dir).groupBy("user_id").agg(F.count("*").alias("n")).filter("n >= 70")


@op("agg_collect", f"{LP} SELECT traj_id, string_agg(leaf_no::VARCHAR, '-' ORDER BY leaf_no) AS leaves FROM (SELECT DISTINCT traj_id, leaf_no FROM lp) GROUP BY traj_id")
def _(spark, sf_dir):
    a = cover.postings_array(Setting(spark, sf_dir).indexed.members)
    return a.select("traj_id", F.array_join(F.transform("leaves", lambda x: x.cast("string")), "-").alias("leaves"))


# ---- windows ----


def _daily(spark, sf_dir):
    return ev(spark, sf_dir).groupBy(F.expr(f"(t_us - {day(1)}) div {24 * HOUR}").alias("day"), "user_id").agg(F.count("*").alias("n"))


_dsql = f"SELECT (epoch_us(ts) - {day(1)}) // (24 * {HOUR}) AS day, user_id, count(*) AS n FROM events GROUP BY ALL"


@op("win_rank", f"SELECT day, user_id, n, row_number() OVER (PARTITION BY day ORDER BY n DESC, user_id)::INTEGER AS rn, rank() OVER (PARTITION BY day ORDER BY n DESC)::INTEGER AS rk, dense_rank() OVER (PARTITION BY day ORDER BY n DESC)::INTEGER AS dr FROM ({_dsql})")
def _(spark, sf_dir):
    w = Window.partitionBy("day").orderBy(F.desc("n"))
    return _daily(spark, sf_dir).select("day", "user_id", "n", F.row_number().over(w.orderBy(F.desc("n"), "user_id")).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"))


@op("win_ntile", f"SELECT day, user_id, ntile(4) OVER (PARTITION BY day ORDER BY n, user_id)::INTEGER AS quarter FROM ({_dsql})")
def _(spark, sf_dir):
    return _daily(spark, sf_dir).select("day", "user_id", F.ntile(4).over(Window.partitionBy("day").orderBy("n", "user_id")).alias("quarter"))


@op("win_lag", f"{PTS} SELECT tie AS event_id, t_us - lag(t_us) OVER w AS gap_us, round(sqrt(pow(x - lag(x) OVER w, 2) + pow(y - lag(y) OVER w, 2)), 6) AS step FROM pts WINDOW w AS (PARTITION BY traj_id ORDER BY t_us, tie)")
def _(spark, sf_dir):
    s = attributes.steps(user_events(spark, sf_dir))
    return s.select(F.col("tie").alias("event_id"), (F.col("t_us") - F.col("pt")).alias("gap_us"), F.sqrt(F.pow(F.col("x") - F.col("px"), 2) + F.pow(F.col("y") - F.col("py"), 2)).alias("step"))


@op("win_rows", f"{PTS} SELECT tie AS event_id, round(sum(w) OVER (PARTITION BY traj_id ORDER BY t_us, tie ROWS UNBOUNDED PRECEDING), 6) AS so_far FROM pts")
def _(spark, sf_dir):
    w = Window.partitionBy("traj_id").orderBy("t_us", "tie").rowsBetween(Window.unboundedPreceding, 0)
    return user_events(spark, sf_dir).select(F.col("tie").alias("event_id"), F.sum("w").over(w).alias("so_far"))


@op("win_range", f"{PTS} SELECT tie AS event_id, count(*) OVER (PARTITION BY traj_id ORDER BY t_us RANGE BETWEEN {12 * HOUR} PRECEDING AND CURRENT ROW) AS recent FROM pts")
def _(spark, sf_dir):
    w = Window.partitionBy("traj_id").orderBy("t_us").rangeBetween(-12 * HOUR, 0)
    return user_events(spark, sf_dir).select(F.col("tie").alias("event_id"), F.count("*").over(w).alias("recent"))


@op("win_first_last", f"{PTS} SELECT DISTINCT traj_id, first_value(x) OVER w AS x_first, last_value(x) OVER w AS x_last FROM pts WINDOW w AS (PARTITION BY traj_id ORDER BY t_us, tie ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def _(spark, sf_dir):
    w = Window.partitionBy("traj_id").orderBy("t_us", "tie").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return user_events(spark, sf_dir).select("traj_id", F.first("x").over(w).alias("x_first"), F.last("x").over(w).alias("x_last")).distinct()


# ---- order, limits, sets ----


@op("sort_limit", f"{LP} SELECT leaf_no, n_points FROM catalog ORDER BY n_points DESC, leaf_no LIMIT 25")
def _(spark, sf_dir):
    return Setting(spark, sf_dir).indexed.catalog.select("leaf_no", "n_points").orderBy(F.desc("n_points"), "leaf_no").limit(25)


@op("topk", f"{LP} SELECT leaf_no, n_traj FROM catalog ORDER BY n_traj DESC, leaf_no LIMIT 10")
def _(spark, sf_dir):
    return Setting(spark, sf_dir).indexed.catalog.select("leaf_no", "n_traj").orderBy(F.desc("n_traj"), "leaf_no").limit(10)


@op("topk_per_group", f"{PTS}, s AS (SELECT traj_id, tie, abs(x - lag(x) OVER (PARTITION BY traj_id ORDER BY t_us, tie)) AS step FROM pts) SELECT traj_id, tie AS event_id, round(step, 6) AS step FROM s WHERE step IS NOT NULL QUALIFY row_number() OVER (PARTITION BY traj_id ORDER BY step DESC, tie) <= 3")
def _(spark, sf_dir):
    s = attributes.steps(user_events(spark, sf_dir)).select("traj_id", "tie", F.abs(F.col("x") - F.col("px")).alias("step")).filter("step is not null")
    w = Window.partitionBy("traj_id").orderBy(F.desc("step"), "tie")
    return s.withColumn("k", F.row_number().over(w)).filter("k <= 3").select("traj_id", F.col("tie").alias("event_id"), "step")


for _name, _word, _f in (("union", "UNION", lambda a, b: a.union(b).distinct()), ("intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("except", "EXCEPT", lambda a, b: a.exceptAll(b))):
    op(f"set_{_name}", f"{sql.base()} SELECT leaf_no FROM cover WHERE qid = 1 {_word} SELECT leaf_no FROM cover WHERE qid = 3")(
        lambda spark, sf_dir, f=_f: (lambda c: f(c.filter("qid = 1").select("leaf_no"), c.filter("qid = 3").select("leaf_no")))(Setting(spark, sf_dir).cover)
    )

# ---- nested values ----


@op("array_funcs", f"{LP}, m AS (SELECT DISTINCT traj_id, leaf_no FROM lp) SELECT traj_id, count(*)::INTEGER AS n, count(*) FILTER (leaf_no < 40)::INTEGER AS low, sum(leaf_no)::BIGINT AS total, bool_or(leaf_no = 7) AS has_7, bool_and(leaf_no >= 0) AS sound FROM m GROUP BY traj_id")
def _(spark, sf_dir):
    a = cover.postings_array(Setting(spark, sf_dir).indexed.members)
    zero = F.lit(0).cast("long")
    return a.select(
        "traj_id", F.size("leaves").alias("n"), F.size(F.filter("leaves", lambda x: x < 40)).alias("low"), F.aggregate("leaves", zero, lambda acc, x: acc + x).alias("total"),
        F.exists("leaves", lambda x: x == 7).alias("has_7"), F.forall("leaves", lambda x: x >= 0).alias("sound"),
    )


@op("map_funcs", f"{PTS}, {sql.attrs()} SELECT traj_id, {r('length')}, (n_points > 3000)::INTEGER + (duration_s > 3000)::INTEGER + (span_area > 3000)::INTEGER + (per_hour > 3000)::INTEGER + (length > 3000)::INTEGER + (mean_speed > 3000)::INTEGER + (total_w > 3000)::INTEGER AS large FROM attrs")
def _(spark, sf_dir):
    m = Setting(spark, sf_dir).maps
    return m.select("traj_id", F.element_at("attrs", "length").alias("length"), F.size(F.map_filter("attrs", lambda k, v: v > 3000)).alias("large"))


@op("explode_funcs", f"{LP}, m AS (SELECT DISTINCT traj_id, leaf_no FROM lp) SELECT traj_id, (row_number() OVER (PARTITION BY traj_id ORDER BY leaf_no) - 1)::INTEGER AS pos, leaf_no FROM m")
def _(spark, sf_dir):
    a = cover.postings_array(Setting(spark, sf_dir).indexed.members)
    return a.select("traj_id", F.posexplode("leaves").alias("pos", "leaf_no"))


# ---- time windows ----


@op("windowed_tumbling", f"SELECT (epoch_us(ts) // (24 * {HOUR})) * 24 * {HOUR} AS from_us, count(DISTINCT user_id) AS users FROM events GROUP BY ALL")
def _(spark, sf_dir):
    e = ev(spark, sf_dir).withColumn("at", F.timestamp_micros("t_us"))
    return e.groupBy(F.window("at", "1 day")).agg(F.countDistinct("user_id").alias("users")).select(F.unix_micros("window.start").alias("from_us"), "users")


@op("windowed_sliding", f"SELECT (epoch_us(ts) // (24 * {HOUR}) - back) * 24 * {HOUR} AS from_us, count(DISTINCT user_id) AS users FROM events, (SELECT unnest([0, 1]) AS back) GROUP BY ALL")
def _(spark, sf_dir):
    e = ev(spark, sf_dir).withColumn("at", F.timestamp_micros("t_us"))
    return e.groupBy(F.window("at", "2 days", "1 day")).agg(F.countDistinct("user_id").alias("users")).select(F.unix_micros("window.start").alias("from_us"), "users")


@op("sessions", f"WITH {SESSIONS} SELECT user_id, from_us, n FROM ss")
def _(spark, sf_dir):
    e = ev(spark, sf_dir).withColumn("at", F.timestamp_micros("t_us"))
    s = e.groupBy("user_id", F.session_window("at", "6 hours 1 microsecond")).agg(F.count("*").alias("n"))
    return s.select("user_id", F.unix_micros("session_window.start").alias("from_us"), "n")
