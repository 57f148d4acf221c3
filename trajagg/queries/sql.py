"""The catalogue's setting as SQL for DuckDB, built of named common table expressions, to hold the Spark results against."""

from __future__ import annotations

from ..plans import workload
from ..sources.mappings import EVENTS, ITEMS
from .fixtures import GRID, INDEX, MANY, PACKED, PLAIN, RATIO, REPS, SEED

SOURCES = {
    "user_events": ("SELECT user_id AS traj_id, value AS x, CAST(json_extract_string(props, '$.k') AS INTEGER)::DOUBLE AS y, epoch_us(ts) AS t_us, value AS w, event_id AS tie FROM events", EVENTS),
    "customer_items": ("SELECT o_custkey AS traj_id, l_extendedprice AS x, p_retailprice AS y, epoch_us(l_shipdate) AS t_us, l_quantity AS w, "
        "{'a': l_orderkey, 'b': l_linenumber, 'c': l_partkey, 'd': l_suppkey, 'e': l_quantity, 'f': l_extendedprice, 'g': l_discount, 'h': l_tax} AS tie "
        "FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey", ITEMS),
    "order_items": ("SELECT l_orderkey AS traj_id, l_extendedprice AS x, p_retailprice AS y, epoch_us(l_shipdate) AS t_us, l_quantity AS w, 0 AS tie FROM lineitem JOIN part ON l_partkey = p_partkey", ITEMS),
    "supplier_items": ("SELECT l_suppkey AS traj_id, l_extendedprice AS x, p_retailprice AS y, epoch_us(l_shipdate) AS t_us, l_quantity AS w, 0 AS tie FROM lineitem JOIN part ON l_partkey = p_partkey", ITEMS),
    "conversation_turns": ("SELECT conv_id AS traj_id, length(coalesce(text, ''))::DOUBLE AS x, "
        "CASE role WHEN 'system' THEN 0.0 WHEN 'user' THEN 1.0 WHEN 'assistant' THEN 2.0 ELSE 3.0 END::DOUBLE AS y, turn * 1000000 AS t_us, 1.0::DOUBLE AS w, md5(text) AS tie FROM conversations", None),
}
EXTENT = "count(*) AS n_points, count(DISTINCT traj_id) AS n_traj, min(x) AS x_lo, max(x) AS x_hi, min(y) AS y_lo, max(y) AS y_hi, min(t_us) AS t_lo, max(t_us) AS t_hi"
U = "('0x' || substr(md5({}), 1, 15))::BIGINT"


def attrs(points: str = "pts", name: str = "attrs") -> str:
    return f"""st AS (SELECT *, lag(x) OVER w AS px, lag(y) OVER w AS py FROM {points} WINDOW w AS (PARTITION BY traj_id ORDER BY t_us, tie)),
at0 AS (SELECT traj_id, count(*) AS n_points, (max(t_us) - min(t_us)) / 1e6 AS duration_s, (max(x) - min(x)) * (max(y) - min(y)) AS span_area,
  sum(coalesce(sqrt((x - px) * (x - px) + (y - py) * (y - py)), 0.0)) AS length, sum(w) AS total_w FROM st GROUP BY traj_id),
{name} AS (SELECT traj_id, n_points, duration_s, span_area, CASE WHEN duration_s > 0 THEN n_points / (duration_s / 3600) ELSE 0.0 END AS per_hour, length,
  CASE WHEN duration_s > 0 THEN length / (duration_s / 3600) ELSE 0.0 END AS mean_speed, total_w FROM at0)"""


def z(depth: int) -> str:
    return " + ".join(f"((((px << ({depth} - d)) >> {b}) & 1) << {2 * b}) + ((((py << ({depth} - d)) >> {b}) & 1) << {2 * b + 1})" for b in range(depth))


def quad(i=INDEX, d=EVENTS, points: str = "pts", p: str = "") -> str:
    """CTEs up to ``{p}lp`` (points with leaf_no) and ``{p}catalog``; ``p`` prefixes the names."""
    side = 1 << i.depth
    head = f"""{p}cel AS (SELECT *, least({side - 1}, CAST(floor((x - {d.x0}) / ({d.x1} - {d.x0}) * {side}) AS BIGINT)) AS ix, least({side - 1}, CAST(floor((y - {d.y0}) / ({d.y1} - {d.y0}) * {side}) AS BIGINT)) AS iy,
  (t_us - {d.t0}) // {i.bucket_us} AS tb FROM {points})"""

    def tree(src: str, slab: str) -> str:
        by = f"{slab}, " if slab else ""
        return f"""{p}hist AS (SELECT {by}ix, iy, count(*) AS n FROM {src} GROUP BY ALL),
{p}anc AS (SELECT h.*, d, ix >> ({i.depth} - d)::BIGINT AS px, iy >> ({i.depth} - d)::BIGINT AS py FROM {p}hist h, (SELECT unnest(range(0, {i.depth + 1})) AS d)),
{p}heavy AS (SELECT {by}d, px, py, sum(n) AS total FROM {p}anc GROUP BY ALL),
{p}quad AS (SELECT {by}ix, iy, min(d) AS d FROM {p}anc JOIN {p}heavy USING ({by}d, px, py) WHERE total <= {i.cell_cap} OR d = {i.depth} GROUP BY ALL)"""

    def slot(src: str, by: str) -> str:
        part = f"PARTITION BY {by} " if by else ""
        return f"""{p}slots AS (SELECT {by + ', ' if by else ''}tb, (coalesce(sum(n) OVER ({part}ORDER BY tb ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) // {i.slot_cap})::BIGINT AS slot
  FROM (SELECT {by + ', ' if by else ''}tb, count(*) AS n FROM {src} GROUP BY ALL))"""

    cq = f"c.*, d, c.ix >> ({i.depth} - d)::BIGINT AS px, c.iy >> ({i.depth} - d)::BIGINT AS py"
    if i.order == "space_time":
        mid = f"""{tree(f'{p}cel', '')},
{p}cq AS (SELECT {cq} FROM {p}cel c JOIN {p}quad USING (ix, iy)),
{slot(f'{p}cq', 'd, px, py')},
{p}cs AS (SELECT c.*, slot FROM {p}cq c JOIN {p}slots USING (d, px, py, tb))"""
        order = "z, d, slot"
    else:
        mid = f"""{slot(f'{p}cel', '')},
{p}cc AS (SELECT c.*, slot FROM {p}cel c JOIN {p}slots USING (tb)),
{tree(f'{p}cc', 'slot')},
{p}cs AS (SELECT {cq} FROM {p}cc c JOIN {p}quad USING (slot, ix, iy))"""
        order = "slot, z, d"
    return f"""{head},
{mid},
{p}zl AS (SELECT DISTINCT d, px, py, slot, {z(i.depth)} AS z FROM {p}cs),
{p}lv AS (SELECT *, row_number() OVER (ORDER BY {order}) - 1 AS leaf_no FROM {p}zl),
{p}lp AS (SELECT c.*, leaf_no FROM {p}cs c JOIN {p}lv USING (d, px, py, slot)),
{p}catalog AS (SELECT leaf_no, d, px, py, slot, {EXTENT} FROM {p}lp GROUP BY ALL)"""


def grid(d=EVENTS) -> str:
    at = lambda v, lo, hi, n: f"least({n - 1}, CAST(floor(({v} - {lo}) / ({hi} - {lo}) * {n}) AS BIGINT))"
    return f"""gp AS (SELECT *, (least({GRID.nt - 1}, ((t_us - {d.t0}) * {GRID.nt}) // {d.t1 - d.t0}) * {GRID.ny} + {at('y', d.y0, d.y1, GRID.ny)}) * {GRID.nx} + {at('x', d.x0, d.x1, GRID.nx)} AS leaf_no FROM pts),
gcatalog AS (SELECT leaf_no, {EXTENT} FROM gp GROUP BY ALL)"""


def packed() -> str:
    i = PACKED
    return f"""k1 AS (SELECT *, ntile({i.nx}) OVER (ORDER BY x, y, t_us, traj_id) - 1 AS sx FROM pts),
k2 AS (SELECT *, ntile({i.ny}) OVER (PARTITION BY sx ORDER BY y, x, t_us, traj_id) - 1 AS sy FROM k1),
k3 AS (SELECT *, ntile({i.nt}) OVER (PARTITION BY sx, sy ORDER BY t_us, x, y, traj_id) - 1 AS st FROM k2),
kp AS (SELECT *, (sx * {i.ny} + sy) * {i.nt} + st AS leaf_no FROM k3),
kcatalog AS (SELECT leaf_no, {EXTENT} FROM kp GROUP BY ALL)"""


def query_rows(specs=PLAIN) -> str:
    rows = ", ".join(f"({q.qid}, {q.x[0]}::DOUBLE, {q.x[1]}::DOUBLE, {q.y[0]}::DOUBLE, {q.y[1]}::DOUBLE, {q.t[0]}, {q.t[1]})" for q in specs)
    limits = ", ".join(f"({q.qid}, '{a}', {lo}::DOUBLE, {hi}::DOUBLE)" for q in specs for a, lo, hi in q.ranges) or "(NULL::INTEGER, '', 0.0::DOUBLE, 0.0::DOUBLE)"
    goals = ", ".join(f"({q.qid}, {q.eps or 'NULL'}::DOUBLE, {q.alpha or 'NULL'}::DOUBLE)" for q in specs)
    return f"""q(qid, x_lo, x_hi, y_lo, y_hi, t_lo, t_hi) AS (VALUES {rows}),
goal(qid, eps, alpha) AS (VALUES {goals}),
lim(qid, attr, lo, hi) AS (VALUES {limits})"""


def segments(specs) -> str:
    """``seg``: the segments that a query allows."""
    rows = ", ".join(f"({q.qid}, '{v}')" for q in specs for _, among in q.members for v in among)
    return f"seg(qid, v) AS (VALUES {rows})"


SEGMENT = " AND (q.qid NOT IN (SELECT qid FROM seg) OR EXISTS (SELECT 1 FROM seg JOIN customer ON c_mktsegment = seg.v WHERE seg.qid = q.qid AND c_custkey = a.traj_id))"
GOAL = "SELECT qid, n, coalesce(greatest(1, ceil(ln(2 / alpha) * pow(delta * n, 2) / (2 * eps * eps)))::BIGINT, n) AS budget FROM (SELECT qid, count(*) AS n, max(n_traj) AS delta FROM cover JOIN catalog USING (leaf_no) GROUP BY qid) JOIN goal USING (qid)"
SHARE = f"SELECT qid, n, greatest(1, (n * {RATIO} + 500) // 1000) AS budget FROM nn"


def covers(catalog: str = "catalog", points: str = "lp", budget: str = SHARE, also: str = "") -> str:
    return f"""cover AS (SELECT q.qid, c.leaf_no, c.x_lo >= q.x_lo AND c.x_hi < q.x_hi AND c.y_lo >= q.y_lo AND c.y_hi < q.y_hi AND c.t_lo >= q.t_lo AND c.t_hi < q.t_hi AS whole
  FROM {catalog} c JOIN q ON c.x_lo < q.x_hi AND c.x_hi >= q.x_lo AND c.y_lo < q.y_hi AND c.y_hi >= q.y_lo AND c.t_lo < q.t_hi AND c.t_hi >= q.t_lo),
members AS (SELECT DISTINCT leaf_no, traj_id FROM {points}),
nn AS (SELECT qid, count(*) AS n FROM cover GROUP BY qid),
bud AS ({budget}),
inpts AS (SELECT q.qid, p.* FROM {points} p JOIN q ON p.x >= q.x_lo AND p.x < q.x_hi AND p.y >= q.y_lo AND p.y < q.y_hi AND p.t_us >= q.t_lo AND p.t_us < q.t_hi),
cpairs AS (SELECT qid, leaf_no, traj_id FROM members JOIN cover USING (leaf_no)),
ipairs AS (SELECT DISTINCT qid, leaf_no, traj_id FROM inpts),
along AS (UNPIVOT (SELECT traj_id, n_points::DOUBLE AS n_points, duration_s, span_area, per_hour, length, mean_speed, total_w FROM attrs) ON n_points, duration_s, span_area, per_hour, length, mean_speed, total_w INTO NAME attr VALUE v),
failed AS (SELECT DISTINCT l.qid, a.traj_id FROM along a JOIN lim l ON a.attr = l.attr WHERE NOT (v BETWEEN lo AND hi)),
mt AS (SELECT q.qid, a.traj_id, a.n_points, a.length, a.mean_speed FROM attrs a CROSS JOIN q WHERE NOT EXISTS (SELECT 1 FROM failed f WHERE f.qid = q.qid AND f.traj_id = a.traj_id){also})"""


def values(pairs: str = "cpairs", reps: int = REPS) -> str:
    return f"""kk AS (SELECT qid, traj_id, count(*) AS k FROM {pairs} GROUP BY ALL),
fv AS (SELECT qid, leaf_no, sum(1.0 / k) AS f, sum(length / k) AS h, count(*) AS g FROM {pairs} JOIN kk USING (qid, traj_id) JOIN mt USING (qid, traj_id) GROUP BY ALL),
rk AS (SELECT qid, leaf_no, row_number() OVER (PARTITION BY qid ORDER BY leaf_no) - 1 AS rank FROM cover),
truth AS (SELECT qid, count(*) AS n_traj, sum(length) AS total, avg(length) AS mean FROM (SELECT DISTINCT qid, traj_id FROM {pairs}) JOIN mt USING (qid, traj_id) GROUP BY qid),
dr AS (SELECT qid, rep, t, leaf_no FROM (SELECT qid, rep, t, {U.format(f"'{SEED}:' || qid || ':' || rep || ':' || t")} % n AS rank
  FROM bud, (SELECT unnest(range(1, {reps + 1})) AS rep), LATERAL (SELECT unnest(range(1, budget + 1)) AS t)) JOIN rk USING (qid, rank)),
est AS (SELECT qid, rep, n, budget, count(DISTINCT leaf_no) AS leaves_read, n / budget::DOUBLE * sum(coalesce(f, 0.0)) AS n_traj, n / budget::DOUBLE * sum(coalesce(h, 0.0)) AS total,
  sum(coalesce(h, 0.0)) / nullif(sum(coalesce(f, 0.0)), 0) AS mean FROM dr LEFT JOIN fv USING (qid, leaf_no) JOIN bud USING (qid) GROUP BY qid, rep, n, budget)"""


def shared(rounding: str = "(budget * m + n - 1) // n", reps: int = REPS) -> str:
    return f"""sg AS (SELECT leaf_no, string_agg(qid::VARCHAR, ',' ORDER BY qid) AS sig FROM cover GROUP BY leaf_no),
sm AS (SELECT sig, count(*) AS m FROM sg GROUP BY sig),
al0 AS (SELECT sig, m, CAST(unnest(string_split(sig, ',')) AS INTEGER) AS qid FROM sm),
al1 AS (SELECT sig, qid, m, n, budget, {rounding} AS share FROM al0 JOIN bud USING (qid)),
al AS (SELECT *, max(share) OVER (PARTITION BY sig) AS drawn FROM al1),
srk AS (SELECT sig, leaf_no, row_number() OVER (PARTITION BY sig ORDER BY leaf_no) - 1 AS rank FROM sg),
sdr AS (SELECT sig, rep, t, leaf_no FROM (SELECT sig, rep, t, {U.format(f"'{SEED}:' || sig || ':' || rep || ':' || t")} % m AS rank
  FROM (SELECT DISTINCT sig, m, drawn FROM al WHERE drawn > 0), (SELECT unnest(range(1, {reps + 1})) AS rep), LATERAL (SELECT unnest(range(1, drawn + 1)) AS t)) JOIN srk USING (sig, rank))"""


def shared_estimates(weights: str = "m / share::DOUBLE") -> str:
    return f"""sest AS (SELECT qid, rep, count(*) AS draws_used, sum({weights} * coalesce(f, 0.0)) AS n_traj, sum({weights} * coalesce(h, 0.0)) AS total
  FROM sdr JOIN al USING (sig) LEFT JOIN fv USING (qid, leaf_no) WHERE t <= share GROUP BY ALL)"""


RATIOS = f"rat(ratio) AS (VALUES {', '.join(f'({x})' for x in workload.RATIOS)})"


def sweep(reps: int = REPS) -> str:
    """``sw`` and ``er``: single estimates and their errors at all ratios, from prefixes of one draw list."""
    return f"""fd AS (SELECT qid, rep, t, leaf_no FROM (SELECT qid, rep, t, {U.format(f"'{SEED}:' || qid || ':' || rep || ':' || t")} % n AS rank
  FROM nn, (SELECT unnest(range(1, {reps + 1})) AS rep), LATERAL (SELECT unnest(range(1, greatest(1, (n * 256 + 500) // 1000) + 1)) AS t)) JOIN rk USING (qid, rank)),
{RATIOS},
sw AS (SELECT qid, rep, ratio, budget, n / budget::DOUBLE * sum(coalesce(f, 0.0)) AS n_traj FROM (SELECT qid, n, ratio, greatest(1, (n * ratio + 500) // 1000) AS budget FROM nn, rat)
  JOIN fd USING (qid) LEFT JOIN fv USING (qid, leaf_no) WHERE t <= budget GROUP BY qid, rep, ratio, n, budget),
er AS (SELECT qid, rep, ratio, sw.budget, (sw.n_traj - truth.n_traj) / truth.n_traj AS err FROM sw JOIN truth USING (qid))"""


def shared_sweep(reps: int = MANY) -> str:
    """``ger``: errors of the shared estimates at all ratios, after ``shared()``."""
    return f"""{RATIOS},
bg AS (SELECT ratio, qid, n, greatest(1, (n * ratio + 500) // 1000) AS budget FROM nn, rat),
gal AS (SELECT ratio, sig, qid, m, (budget * m + n - 1) // n AS share FROM al0 JOIN bg USING (qid)),
gdr AS (SELECT sig, rep, t, leaf_no FROM (SELECT sig, rep, t, {U.format(f"'{SEED}:' || sig || ':' || rep || ':' || t")} % m AS rank
  FROM (SELECT sig, m, max(share) AS drawn FROM gal GROUP BY ALL), (SELECT unnest(range(1, {reps + 1})) AS rep), LATERAL (SELECT unnest(range(1, drawn + 1)) AS t)) JOIN srk USING (sig, rank)),
gest AS (SELECT ratio, qid, rep, sum(m / share::DOUBLE * coalesce(f, 0.0)) AS n_traj FROM gdr JOIN gal USING (sig) LEFT JOIN fv USING (qid, leaf_no) WHERE t <= share GROUP BY ALL),
ger AS (SELECT ratio, qid, rep, (gest.n_traj - truth.n_traj) / truth.n_traj AS err FROM gest JOIN truth USING (qid))"""


def box(errors: str) -> str:
    """Quartiles, whiskers and outliers of ``err`` by ratio."""
    fits = "err BETWEEN q1 - 1.5 * (q3 - q1) AND q3 + 1.5 * (q3 - q1)"
    return (
        f", bq AS (SELECT ratio, quantile_cont(err, 0.25) AS q1, quantile_cont(err, 0.5) AS med, quantile_cont(err, 0.75) AS q3 FROM {errors} GROUP BY ratio) "
        f"SELECT ratio, round(q1, 6) AS q1, round(med, 6) AS med, round(q3, 6) AS q3, round(min(err) FILTER ({fits}), 6) AS low, round(max(err) FILTER ({fits}), 6) AS high, "
        f"count(*) FILTER (NOT ({fits})) AS outliers FROM {errors} JOIN bq USING (ratio) GROUP BY ratio, q1, med, q3"
    )


def base(specs=PLAIN, *more: str, mapping: str = "user_events", index=INDEX, **how) -> str:
    source, domain = SOURCES[mapping]
    listed = [segments(specs)] if any(q.members for q in specs) else []
    return ",\n".join([f"WITH pts AS ({source})", attrs(), quad(index, domain), query_rows(specs), *listed, covers(also=SEGMENT if listed else "", **how), *more])


def with_values(specs=PLAIN, *more: str, pairs: str = "cpairs", reps: int = REPS, **how) -> str:
    return base(specs, values(pairs, reps), *more, **how)
