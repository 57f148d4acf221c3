"""Accuracy and cost measures over estimates (qid, rep, n_traj, ...) and truth (qid, n_traj)."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def relative_error(estimates: DataFrame, truth: DataFrame) -> DataFrame:
    """Estimates with ``err``: (estimate - truth) / truth."""
    t = F.broadcast(truth.select("qid", F.col("n_traj").alias("true_n")))
    return estimates.join(t, "qid").withColumn("err", (F.col("n_traj") - F.col("true_n")) / F.col("true_n"))


def nmse(errors: DataFrame, by: list[str]) -> DataFrame:
    """Normalised root mean square error over repetitions of each query."""
    return errors.groupBy("qid", *by).agg(F.sqrt(F.avg(F.col("err") * F.col("err"))).alias("nmse"))


def box_summary(errors: DataFrame, by: list[str], column: str = "err") -> DataFrame:
    """Quartiles, whiskers (the extreme values within 1.5 interquartile ranges) and the number beyond them."""
    q = errors.groupBy(*by).agg(*(F.percentile(column, F.lit(p)).alias(n) for n, p in (("q1", 0.25), ("med", 0.5), ("q3", 0.75))))
    rows = errors.join(F.broadcast(q), by) if by else errors.crossJoin(F.broadcast(q))
    fits = F.col(column).between(F.col("q1") - 1.5 * (F.col("q3") - F.col("q1")), F.col("q3") + 1.5 * (F.col("q3") - F.col("q1")))
    return rows.groupBy(*by, "q1", "med", "q3").agg(F.min(F.when(fits, F.col(column))).alias("low"), F.max(F.when(fits, F.col(column))).alias("high"), F.count_if(~fits).alias("outliers"))


def coverage(estimates: DataFrame, truth: DataFrame, eps) -> DataFrame:
    """``qid, violations``: share of estimates off by more than eps."""
    t = F.broadcast(truth.select("qid", F.col("n_traj").alias("true_n")))
    return estimates.join(t, "qid").groupBy("qid").agg(F.avg((F.abs(F.col("n_traj") - F.col("true_n")) > eps).cast("double")).alias("violations"))


def bias_variance(estimates: DataFrame, truth: DataFrame) -> DataFrame:
    """``qid, bias, variance`` of estimates."""
    t = F.broadcast(truth.select("qid", F.col("n_traj").alias("true_n")))
    return estimates.join(t, "qid").groupBy("qid").agg(F.avg(F.col("n_traj") - F.col("true_n")).alias("bias"), F.var_pop("n_traj").alias("variance"))


def search_cost(draws: DataFrame, n: DataFrame, catalog: DataFrame) -> DataFrame:
    """``qid, rep, draws, leaves_read, points_read, share``: what sampling reads, and its share of the leaves that an exhaustive answer reads."""
    leaves = draws.groupBy("qid", "rep", "leaf_no").agg(F.count("*").alias("m")).join(catalog.select("leaf_no", "n_points"), "leaf_no")
    a = leaves.groupBy("qid", "rep").agg(F.sum("m").alias("draws"), F.count("*").alias("leaves_read"), F.sum("n_points").alias("points_read"))
    return a.join(F.broadcast(n.select("qid", "n")), "qid").select("qid", "rep", "draws", "leaves_read", "points_read", (F.col("leaves_read") / F.col("n")).alias("share"))


def boundary_bias(cover_truth: DataFrame, clip_truth: DataFrame) -> DataFrame:
    """``qid, bias``: how far counting touched leaves as a whole overstates."""
    return relative_error(cover_truth, clip_truth).select("qid", F.col("err").alias("bias"))


def seconds(make) -> float:
    """Seconds to make a DataFrame (or several, one after the other) and to compute all of it; making may run jobs of its own."""
    began = time.perf_counter()
    made = make()
    for df in made if isinstance(made, list) else [made]:
        df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def _scans(plan) -> list:
    """The file scans of an executed plan, each once."""
    kind = plan.getClass().getSimpleName()
    if kind == "AdaptiveSparkPlanExec":
        return _scans(plan.executedPlan())
    if kind.endswith("QueryStageExec"):
        return _scans(plan.plan())
    if kind == "ReusedExchangeExec":
        return []
    found = [plan] if kind == "FileSourceScanExec" else []
    for part in (plan.children(), plan.subqueries() if kind == "FileSourceScanExec" else None):
        for k in range(part.size() if part is not None else 0):
            found += _scans(part.apply(k))
    return found


def physical_cost(df: DataFrame) -> dict[str, dict[str, int]]:
    """Computes ``df`` and gives, for each table folder that its plan scans, the files, bytes (of those files) and rows read."""
    rows = len(df.collect())
    cost: dict[str, dict[str, int]] = {"answer": {"rows": rows}}
    for scan in _scans(df._jdf.queryExecution().executedPlan()):
        name = str(scan.relation().location().rootPaths().head().getName())
        metric = lambda m, scan=scan: int(scan.metrics().apply(m).value())
        held = cost.setdefault(name, {"files": 0, "bytes": 0, "rows": 0})
        for key, m in (("files", "numFiles"), ("bytes", "filesSize"), ("rows", "numOutputRows")):
            held[key] += metric(m)
    return cost


def time_reduction(exact_s: float, s: float) -> float:
    return (exact_s - s) / exact_s
