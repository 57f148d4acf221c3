"""Attributes of whole trajectories: one shuffle by trajectory, one sort inside it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scalars import euclid, haversine

NUMERIC = ("n_points", "duration_s", "span_area", "per_hour", "length", "mean_speed", "total_w")


def steps(points: DataFrame) -> DataFrame:
    """Each point with the one before it on its trajectory."""
    w = Window.partitionBy("traj_id").orderBy("t_us", "tie")
    return points.withColumns({"px": F.lag("x").over(w), "py": F.lag("y").over(w), "pt": F.lag("t_us").over(w)})


def trajectory_attributes(points: DataFrame, distance: str = "euclid") -> DataFrame:
    """Number of points, duration (s), area of the spatial range, points an hour, length, mean speed (length an hour), total weight."""
    measure = {"euclid": euclid, "haversine": haversine}[distance]
    step = F.coalesce(measure(F.col("px"), F.col("py"), F.col("x"), F.col("y")), F.lit(0.0))
    a = steps(points).groupBy("traj_id").agg(
        F.count("*").alias("n_points"), ((F.max("t_us") - F.min("t_us")) / 1e6).alias("duration_s"),
        ((F.max("x") - F.min("x")) * (F.max("y") - F.min("y"))).alias("span_area"), F.sum(step).alias("length"), F.sum("w").alias("total_w"),
    )
    hours = F.col("duration_s") / 3600
    per = lambda v: F.when(hours > 0, v / hours).otherwise(F.lit(0.0))
    return a.select("traj_id", "n_points", "duration_s", "span_area", per(F.col("n_points")).alias("per_hour"), "length", per(F.col("length")).alias("mean_speed"), "total_w")


def attribute_histogram(attrs: DataFrame, column: str, bins: int, low: float, high: float) -> DataFrame:
    """Trajectories in each of ``bins`` equal bins of [low, high); bin 0 lies below, bins + 1 at or above."""
    return attrs.groupBy(F.width_bucket(F.col(column), F.lit(low), F.lit(high), F.lit(bins)).alias("bin")).agg(F.count("*").alias("n_traj"))


def as_map(attrs: DataFrame) -> DataFrame:
    """``traj_id, attrs map<string,double>, tags map<string,string>`` for predicates that come as data: numbers, and strings."""
    def packed(wanted, kind):
        entries = [x for c, t in attrs.dtypes if c != "traj_id" and wanted(t) for x in (F.lit(c), F.col(c).cast(kind))]
        return (F.create_map(*entries) if entries else F.create_map()).cast(f"map<string,{kind}>")

    return attrs.select("traj_id", packed(lambda t: t != "string", "double").alias("attrs"), packed(lambda t: t == "string", "string").alias("tags"))
