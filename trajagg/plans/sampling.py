"""Estimators: leaf contributions, uniform leaf draws, single and shared stratified leaf sampling, and the exact answers.

A trajectory seen in a covered leaf counts 1/k there, k being the covered leaves that it visits, so leaf contributions add up to the number of distinct trajectories
and uniform draws of leaves estimate it without bias.  With several queries at once, leaves covered by the same set of queries form a stratum, each
stratum is drawn once for all its queries, and each query reads the first of those draws that its own share asks for.

Draws are counter-based (``functions.scalars.draw``): draw t of a key is the same for every budget, so smaller budgets are prefixes of larger ones.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import budget as budget_module
from ..functions.scalars import draw
from ..sources import store
from .cover import inside, matching, pairs, visits
from .index import Indexed

# ---- exact answers ----


def exact(indexed: Indexed, queries: DataFrame, cover: DataFrame, attr_maps: DataFrame, boundary: str = "cover", measure: str = "length") -> DataFrame:
    """``qid, n_traj, total, mean``: exhaustive answers over all covered leaves."""
    seen = pairs(indexed, queries, cover, boundary).select("qid", "traj_id").distinct()
    return totals(matching(seen, attr_maps, queries), measure)


def totals(seen: DataFrame, measure: str) -> DataFrame:
    value = F.element_at("attrs", measure)
    return seen.groupBy("qid").agg(F.count("*").alias("n_traj"), F.sum(value).alias("total"), F.avg(value).alias("mean"))


def exact_scan(points: DataFrame, queries: DataFrame, attr_maps: DataFrame, measure: str = "length") -> DataFrame:
    """The same for points inside the boxes, without an index."""
    seen = inside(points.select("traj_id", "x", "y", "t_us"), queries).select("qid", "traj_id").distinct()
    return totals(matching(seen, attr_maps, queries), measure)


def exact_from_postings(members: DataFrame, cover: DataFrame) -> DataFrame:
    """Distinct trajectories from the pair relation alone (no attribute ranges)."""
    return members.join(cover, "leaf_no").groupBy("qid").agg(F.countDistinct("traj_id").alias("n_traj"))


def naive_leaf_sum(catalog: DataFrame, cover: DataFrame) -> DataFrame:
    """Leaf counts added up: what goes wrong for distinct trajectories."""
    return catalog.join(cover, "leaf_no").groupBy("qid").agg(F.sum("n_traj").alias("leaf_sum"))


# ---- leaf contributions ----


def leaf_values(indexed: Indexed, queries: DataFrame, cover: DataFrame, attr_maps: DataFrame, leaves: DataFrame | None = None, boundary: str = "cover", measure: str = "length", reads: store.Settled | None = None) -> DataFrame:
    """``qid, leaf_no, f, h, g``: sums of 1/k and of measure/k, and the plain count, over the matching trajectories of a leaf.

    ``leaves`` (qid, leaf_no): the leaves wanted; k is then looked up for the trajectories of those leaves only.  ``reads``: the same leaves with their
    blocks and counts, where the index is stored: then no other leaf is read."""
    if leaves is None:
        wanted = pairs(indexed, queries, cover, boundary)
        k = visits(wanted)
    else:
        leaves = leaves.select("qid", "leaf_no").distinct()
        if boundary != "cover":
            every = pairs(indexed, queries, cover, boundary)
            wanted = every.join(leaves, ["qid", "leaf_no"], "left_semi")
            postings = every.join(wanted.select("qid", "traj_id").distinct(), ["qid", "traj_id"], "left_semi")
        else:
            held = indexed.members if reads is None else store.read_leaves(leaves.sparkSession, indexed.path, reads)
            wanted = held.select("leaf_no", "traj_id").join(leaves, "leaf_no")
            touched = wanted.select("traj_id").distinct()
            postings = indexed.members.join(touched, "traj_id", "left_semi") if reads is None else store.read_postings(leaves.sparkSession, indexed.path, touched, most_touched(reads))
            postings = postings.select("leaf_no", "traj_id").join(cover.select("qid", "leaf_no"), "leaf_no")
        k = visits(postings)
    rows = matching(wanted.join(k, ["qid", "traj_id"]), attr_maps, queries)
    return rows.groupBy("qid", "leaf_no").agg(F.sum(1 / F.col("k")).alias("f"), F.sum(F.element_at("attrs", measure) / F.col("k")).alias("h"), F.count("*").alias("g"))


def most_touched(reads: store.Settled) -> int | None:
    """At most so many trajectories are met in the leaves: their counts, added up; None where the leaves are too many to ask."""
    if reads.table is None:
        return None
    return sum(dict(zip(*(reads.table.column(c).to_pylist() for c in ("leaf_no", "n_traj")), strict=True)).values())


def placed(draws: DataFrame, indexed: Indexed) -> store.Settled | None:
    """The draws computed once, each with its leaf's block and count, where the index is stored."""
    return store.settled(draws.join(indexed.catalog.select("leaf_no", "block", "n_traj"), "leaf_no")) if indexed.path else None


def leaf_identity(values: DataFrame) -> DataFrame:
    """Exact count and sum as sums of leaf contributions."""
    return values.groupBy("qid").agg(F.sum("f").alias("n_traj"), F.sum("h").alias("total"))


def inclusion_probability(k: DataFrame, n: DataFrame) -> DataFrame:
    """Probability that one draw meets a trajectory: k / n."""
    return k.join(n, "qid").select("qid", "traj_id", (F.col("k") / F.col("n")).alias("p"))


# ---- draws ----


def ranked(cover: DataFrame) -> DataFrame:
    """``qid, leaf_no, rank``: 0-based rank of a leaf in its query's cover.  Partitioned by (query, block of leaves) with offsets, so a query of very many leaves is not one task."""
    rows = cover.select("qid", "leaf_no", F.expr("leaf_no div 65536").alias("block"))
    per = rows.groupBy("qid", "block").agg(F.count("*").alias("m"))
    before = F.coalesce(F.sum("m").over(Window.partitionBy("qid").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    inner = F.row_number().over(Window.partitionBy("qid", "block").orderBy("leaf_no")) - 1
    return rows.withColumn("inner", inner).join(per.select("qid", "block", before.alias("before")), ["qid", "block"]).select("qid", "leaf_no", (F.col("inner") + F.col("before")).alias("rank"))


def per_mille(n, ratio: int):
    """Budget at a ratio given in thousandths of n, rounded, one at least."""
    return F.greatest(F.lit(1), F.expr(f"(n * {ratio} + 500) div 1000")).cast("long")


def draw_leaves(cover: DataFrame, budgets: DataFrame, seed: int, reps: int = 1) -> DataFrame:
    """``qid, rep, t, leaf_no``: draws 1..budget with replacement, each leaf of the cover with probability 1/n.  ``budgets``: qid, n, budget."""
    rows = budgets.withColumn("rep", F.explode(F.sequence(F.lit(1), F.lit(reps)))).withColumn("t", F.explode(F.sequence(F.lit(1).cast("long"), F.col("budget"))))
    rows = rows.withColumn("rank", F.pmod(draw(seed, F.col("qid"), F.col("rep"), F.col("t")), F.col("n")))
    return rows.join(ranked(cover), ["qid", "rank"]).select("qid", "rep", "t", "leaf_no")


def draw_without_replacement(cover: DataFrame, budgets: DataFrame, seed: int, reps: int = 1) -> DataFrame:
    """The first ``budget`` leaves of a seeded order."""
    rows = cover.select("qid", "leaf_no").withColumn("rep", F.explode(F.sequence(F.lit(1), F.lit(reps))))
    rows = rows.withColumn("u", draw(seed, F.col("qid"), F.col("rep"), F.col("leaf_no")))
    rows = rows.withColumn("t", F.row_number().over(Window.partitionBy("qid", "rep").orderBy("u", "leaf_no")).cast("long")).drop("u")
    return rows.join(F.broadcast(budgets.select("qid", "budget")), "qid").filter("t <= budget").select("qid", "rep", "t", "leaf_no")


# ---- single leaf sampling ----


def estimates(draws: DataFrame, values: DataFrame, budgets: DataFrame) -> DataFrame:
    """``qid, rep, n, budget, leaves_read, n_traj, total, mean``: (n / budget) times what the draws hold; a leaf drawn twice is read once and counts twice."""
    times = draws.groupBy("qid", "rep", "leaf_no").agg(F.count("*").alias("m")) if "m" not in draws.columns else draws
    got = times.join(values, ["qid", "leaf_no"], "left")
    sums = got.groupBy("qid", "rep").agg(
        F.count("*").alias("leaves_read"), F.sum(F.coalesce("f", F.lit(0.0)) * F.col("m")).alias("sf"), F.sum(F.coalesce("h", F.lit(0.0)) * F.col("m")).alias("sh")
    )
    scale = F.col("n") / F.col("budget")
    return sums.join(F.broadcast(budgets), "qid").select(
        "qid", "rep", "n", "budget", "leaves_read", (scale * F.col("sf")).alias("n_traj"), (scale * F.col("sh")).alias("total"), F.try_divide(F.col("sh"), F.nullif("sf", F.lit(0.0))).alias("mean")
    )


def estimate(indexed: Indexed, queries: DataFrame, cover: DataFrame, attr_maps: DataFrame, budgets: DataFrame, seed: int, reps: int = 1, boundary: str = "cover", measure: str = "length", replacement: bool = True) -> DataFrame:
    """Single leaf sampling of each query by itself.  Of a stored index only the drawn leaves' blocks and the postings are read, and the draws are computed
    once; of an index in memory the pair relation is scanned."""
    draws = (draw_leaves if replacement else draw_without_replacement)(cover, budgets, seed, reps)
    times = draws.groupBy("qid", "rep", "leaf_no").agg(F.count("*").alias("m"))
    reads = placed(times, indexed) if boundary == "cover" else None
    times = times if reads is None else reads.frame
    return estimates(times, leaf_values(indexed, queries, cover, attr_maps, times, boundary, measure, reads), budgets)


def sweep(draws: DataFrame, values: DataFrame, n: DataFrame, ratios: list[int]) -> DataFrame:
    """``qid, rep, ratio, budget, n_traj``: estimates at all ratios (thousandths) from prefixes of one draw list."""
    grid = F.explode(F.array(*(F.struct(F.lit(r).alias("ratio"), per_mille(F.col("n"), r).alias("budget")) for r in ratios))).alias("g")
    steps = F.broadcast(n.select("qid", "n", grid).select("qid", "n", "g.*"))
    rows = draws.join(values, ["qid", "leaf_no"], "left").join(steps, "qid").filter("t <= budget")
    sums = rows.groupBy("qid", "rep", "ratio", "n", "budget").agg(F.sum(F.coalesce("f", F.lit(0.0))).alias("sf"))
    return sums.select("qid", "rep", "ratio", "budget", (F.col("n") / F.col("budget") * F.col("sf")).alias("n_traj"))


def progressive(draws: DataFrame, values: DataFrame, n: DataFrame, points: list[int]) -> DataFrame:
    """``qid, rep, budget, n_traj, half_width``: estimates after growing numbers of draws, with the 95 % half-width of their own spread."""
    at = F.broadcast(n.select("qid", "n", F.explode(F.array(*map(F.lit, points))).alias("budget")))
    rows = draws.join(values, ["qid", "leaf_no"], "left").withColumn("f", F.coalesce("f", F.lit(0.0))).join(at, "qid").filter("t <= budget")
    a = rows.groupBy("qid", "rep", "n", "budget").agg(F.avg("f").alias("m"), F.var_pop("f").alias("v"))
    return a.select("qid", "rep", "budget", (F.col("n") * F.col("m")).alias("n_traj"), (1.959963984540054 * F.col("n") * F.sqrt(F.col("v") / F.col("budget"))).alias("half_width"))


def stop_early(steps: DataFrame, eps: float) -> DataFrame:
    """``qid, rep, budget, n_traj, half_width, reached``: of progressive estimates the first whose half-width is at most ``eps``, or the last one."""
    order = Window.partitionBy("qid", "rep").orderBy(F.col("reached").desc(), F.when(F.col("reached"), F.col("budget")).otherwise(-F.col("budget")))
    rows = steps.withColumn("reached", F.col("half_width") <= eps)
    return rows.withColumn("turn", F.row_number().over(order)).filter("turn = 1").select("qid", "rep", "budget", "n_traj", "half_width", "reached")


def grouped(draws: DataFrame, indexed: Indexed, queries: DataFrame, cover: DataFrame, attr_maps: DataFrame, budgets: DataFrame, group) -> DataFrame:
    """``qid, rep, grp, n_traj``: estimates for each value of ``group`` (a column of traj_id and attrs)."""
    every = pairs(indexed, queries, cover)
    rows = matching(every.join(visits(every), ["qid", "traj_id"]), attr_maps, queries).withColumn("grp", group)
    per = rows.groupBy("qid", "leaf_no", "grp").agg(F.sum(1 / F.col("k")).alias("f"))
    sums = draws.join(per, ["qid", "leaf_no"]).groupBy("qid", "rep", "grp").agg(F.sum("f").alias("sf"))
    return sums.join(F.broadcast(budgets), "qid").select("qid", "rep", "grp", (F.col("n") / F.col("budget") * F.col("sf")).alias("n_traj"))


def route(n: DataFrame, min_leaves: int) -> DataFrame:
    """``qid, n, budget, plan``: exact where a query covers few leaves or its budget reaches them all.  ``n``: qid, n, budget."""
    return n.withColumn("plan", F.when((F.col("n") < min_leaves) | (F.col("budget") >= F.col("n")), "exact").otherwise("sample"))


# ---- shared stratified leaf sampling ----


def signatures(cover: DataFrame) -> DataFrame:
    """``leaf_no, sig``: the queries that cover a leaf, ascending, joined by commas.  At most one entry for each query of the set."""
    return cover.groupBy("leaf_no").agg(F.array_sort(F.collect_set("qid")).alias("qids")).select("leaf_no", "qids", F.array_join(F.transform("qids", lambda q: q.cast("string")), ",").alias("sig"))


def strata(signed: DataFrame) -> DataFrame:
    """``sig, qids, m``: leaves of each stratum."""
    return signed.groupBy("sig", "qids").agg(F.count("*").alias("m"))


ROUNDING = {"ceil": "(budget * m + n - 1) div n", "nearest": "(2 * budget * m + n) div (2 * n)", "floor": "(budget * m) div n"}


def allocate(strata_rows: DataFrame, budgets: DataFrame, rounding: str = "ceil") -> DataFrame:
    """``sig, qid, m, n, budget, share, drawn``: a query's share of its budget in a stratum, and the stratum's draws (the largest share)."""
    rows = strata_rows.select("sig", "m", F.explode("qids").alias("qid")).join(F.broadcast(budgets), "qid")
    rows = rows.withColumn("share", F.expr(ROUNDING[rounding]))
    return rows.withColumn("drawn", F.max("share").over(Window.partitionBy("sig")))


def draw_strata(signed: DataFrame, allocation: DataFrame, seed: int, reps: int = 1) -> DataFrame:
    """``sig, rep, t, leaf_no``: draws with replacement inside each stratum."""
    rows = allocation.select("sig", "m", "drawn").distinct().filter("drawn > 0")
    rows = rows.withColumn("rep", F.explode(F.sequence(F.lit(1), F.lit(reps)))).withColumn("t", F.explode(F.sequence(F.lit(1).cast("long"), F.col("drawn"))))
    rows = rows.withColumn("rank", F.pmod(draw(seed, F.col("sig"), F.col("rep"), F.col("t")), F.col("m")))
    place = ranked(signed.select(F.col("sig").alias("qid"), "leaf_no")).withColumnRenamed("qid", "sig")
    return rows.join(place, ["sig", "rank"]).select("sig", "rep", "t", "leaf_no")


def shared_estimates(draws: DataFrame, allocation: DataFrame, values: DataFrame, weights: str = "exact") -> DataFrame:
    """``qid, rep, draws_used, n_traj, total, mean``.  A query takes the first ``share`` draws of each of its strata, with its own leaf values.

    ``exact``: each stratum is scaled by m / share (unbiased for any rounding); ``printed``: all by n / budget."""
    if weights not in ("exact", "printed"):
        raise ValueError("weights: exact or printed")
    used = draws.join(F.broadcast(allocation), "sig").filter("t <= share").join(values, ["qid", "leaf_no"], "left")
    scale = F.col("m") / F.col("share") if weights == "exact" else F.col("n") / F.col("budget")
    sums = used.groupBy("qid", "rep").agg(
        F.count("*").alias("draws_used"), F.sum(scale * F.coalesce("f", F.lit(0.0))).alias("n_traj"), F.sum(scale * F.coalesce("h", F.lit(0.0))).alias("total")
    )
    return sums.withColumn("mean", F.try_divide(F.col("total"), F.nullif("n_traj", F.lit(0.0))))


def shared_sweep(signed: DataFrame, n: DataFrame, values: DataFrame, ratios: list[int], seed: int, reps: int) -> DataFrame:
    """``ratio, qid, rep, n_traj``: shared estimates at all ratios (thousandths), each from the first draws of the same strata."""
    grid = F.explode(F.array(*(F.struct(F.lit(r).alias("ratio"), per_mille(F.col("n"), r).alias("budget")) for r in ratios))).alias("g")
    rows = strata(signed).select("sig", "m", F.explode("qids").alias("qid")).join(F.broadcast(n.select("qid", "n", grid).select("qid", "n", "g.*")), "qid")
    rows = rows.withColumn("share", F.expr(ROUNDING["ceil"]))
    draws = draw_strata(signed, rows.groupBy("sig", "m").agg(F.max("share").alias("drawn")), seed, reps)
    used = draws.join(F.broadcast(rows), "sig").filter("t <= share").join(values, ["qid", "leaf_no"], "left")
    return used.groupBy("ratio", "qid", "rep").agg(F.sum(F.col("m") / F.col("share") * F.coalesce("f", F.lit(0.0))).alias("n_traj"))


def estimate_shared(indexed: Indexed, queries: DataFrame, cover: DataFrame, attr_maps: DataFrame, budgets: DataFrame, seed: int, reps: int = 1, weights: str = "exact", rounding: str = "ceil", measure: str = "length") -> DataFrame:
    """Shared stratified leaf sampling of a set of queries; each drawn leaf is read once for all of them, and of a stored index no other leaf."""
    if weights == "exact" and rounding != "ceil":
        raise ValueError("exact weights need ceil: another rounding may give a stratum no draw")
    signed = signatures(cover)
    allocation = allocate(strata(signed), budgets, rounding)
    if indexed.path:
        allocation = store.settled(allocation).frame
    draws = draw_strata(signed, allocation, seed, reps)
    reads = placed(draws, indexed)
    draws = draws if reads is None else reads.frame.select("sig", "rep", "t", "leaf_no")
    leaves = draws.select("sig", "leaf_no").distinct().join(F.broadcast(allocation.select("sig", "qid")), "sig").select("qid", "leaf_no")
    return shared_estimates(draws, allocation, leaf_values(indexed, queries, cover, attr_maps, leaves, measure=measure, reads=reads), weights)


def budget_saving(allocation: DataFrame, budgets: DataFrame) -> DataFrame:
    """``isls_draws, ssls_draws, read_draws``: draws of the queries by themselves, of the strata, and draws that the queries read."""
    one = allocation.agg(F.sum("share").alias("read_draws"))
    two = allocation.select("sig", "drawn").distinct().agg(F.sum("drawn").alias("ssls_draws"))
    three = budgets.agg(F.sum("budget").alias("isls_draws"))
    return three.crossJoin(two).crossJoin(one)  # one row each


def theoretical_variance(values: DataFrame, cover: DataFrame, signed: DataFrame, budgets: DataFrame) -> DataFrame:
    """``qid, var_single, var_shared, gap``: variances of the two estimators from all leaf values at equal budgets (exact division), and their
    difference, n^2 / B times the variance of the strata's means."""
    rows = cover.select("qid", "leaf_no").join(values, ["qid", "leaf_no"], "left").withColumn("f", F.coalesce("f", F.lit(0.0))).join(signed.select("leaf_no", "sig"), "leaf_no")
    per = rows.groupBy("qid", "sig").agg(F.count("*").alias("m"), F.sum("f").alias("s1"), F.sum(F.col("f") * F.col("f")).alias("s2"))
    q = per.groupBy("qid").agg(F.sum("m").alias("nn"), F.sum("s1").alias("t1"), F.sum("s2").alias("t2"), F.sum(F.col("s2") - F.col("s1") * F.col("s1") / F.col("m")).alias("within"))
    q = q.join(F.broadcast(budgets), "qid")
    single = F.col("n") / F.col("budget") * (F.col("t2") - F.col("t1") * F.col("t1") / F.col("n"))
    shared = F.col("n") / F.col("budget") * F.col("within")
    return q.select("qid", single.alias("var_single"), shared.alias("var_shared"), (single - shared).alias("gap"))


# ---- from guarantees to answers ----


def needs(indexed: Indexed, queries: DataFrame, cover: DataFrame) -> DataFrame:
    """``qid, n, budget, plan`` of each query that covers a leaf, from its own ``eps`` and ``alpha`` and the fullest leaf that it covers (a bound known
    from the catalog); ``exact`` where the budget reaches all its leaves, or no guarantee is asked for."""
    fullest = cover.join(indexed.catalog.select("leaf_no", "n_traj"), "leaf_no").groupBy("qid").agg(F.count("*").alias("n"), F.max("n_traj").alias("delta"))
    need = fullest.join(F.broadcast(queries.select("qid", "eps", "alpha")), "qid")
    need = need.withColumn("budget", F.coalesce(budget_module.required_budget_column(F.col("n"), F.col("delta"), F.col("eps"), F.col("alpha")), F.col("n")))
    return need.select("qid", "n", "budget", F.when(F.col("budget") >= F.col("n"), "exact").otherwise("sample").alias("plan"))


def answer(indexed: Indexed, queries: DataFrame, cover: DataFrame, attr_maps: DataFrame, seed: int) -> DataFrame:
    """``qid, plan, n, budget, n_traj``: each query within its ``eps`` of its count with probability 1 - ``alpha`` at least.

    Queries whose budget reaches all their leaves are answered exactly, the others share stratified draws; queries that cover no leaf count 0."""
    asked = {r["qid"]: (r["eps"], r["alpha"]) for r in queries.select("qid", "eps", "alpha").collect()}  # as many as the caller asks
    for eps, alpha in asked.values():
        budget_module.check(eps, alpha)
    plans = store.settled(needs(indexed, queries, cover)).frame if indexed.path else needs(indexed, queries, cover)
    only = lambda df, plan: df.join(F.broadcast(plans.filter(F.col("plan") == plan).select("qid")), "qid", "left_semi")
    whole = exact(indexed, only(queries, "exact"), only(cover, "exact"), attr_maps).select("qid", F.col("n_traj").cast("double").alias("n_traj"))
    drawn = plans.filter("plan = 'sample'").select("qid", "n", "budget")
    part = estimate_shared(indexed, only(queries, "sample"), only(cover, "sample"), attr_maps, drawn, seed).select("qid", "n_traj")
    every = queries.select("qid").join(plans, "qid", "left").join(whole.unionByName(part), "qid", "left")
    return every.select("qid", F.coalesce("plan", F.lit("exact")).alias("plan"), F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("budget", F.lit(0)).alias("budget"), F.coalesce("n_traj", F.lit(0.0)).alias("n_traj"))


def point_totals(points: DataFrame, queries: DataFrame) -> DataFrame:
    """``qid, n_points, total_w, mean_w``: plain sums over points in the boxes, where nothing has to be distinct."""
    return inside(points, queries).groupBy("qid").agg(F.count("*").alias("n_points"), F.sum("w").alias("total_w"), F.avg("w").alias("mean_w"))
