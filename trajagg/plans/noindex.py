"""What can be said about distinct trajectories without an index: estimates from a uniform sample of points, and sketches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scalars import draw
from .cover import inside


def row_sample_estimate(points: DataFrame, queries: DataFrame, per_mille: int, seed: int) -> DataFrame:
    """``qid, sample, d, linear, root, jackknife`` from a hash sample of points: distinct trajectories seen, scaled up by the rate; singletons scaled by the
    root of the rate and the others kept; first-order jackknife."""
    kept = points.filter(F.pmod(draw(seed, F.col("traj_id"), F.col("t_us")), F.lit(1000)) < per_mille)
    per = inside(kept, queries).groupBy("qid", "traj_id").agg(F.count("*").alias("c"))
    q = F.lit(per_mille / 1000.0)
    a = per.groupBy("qid").agg(F.sum("c").alias("sample"), F.count("*").alias("d"), F.count_if(F.col("c") == 1).alias("once"))
    return a.select(
        "qid", "sample", "d", (F.col("d") / q).alias("linear"), (F.sqrt(1 / q) * F.col("once") + F.col("d") - F.col("once")).alias("root"),
        (F.col("d") / (1 - (1 - q) * F.col("once") / F.col("sample"))).alias("jackknife"),
    )


def hll_estimate(points: DataFrame, queries: DataFrame) -> DataFrame:
    """Distinct trajectories in each box by a sketch of all its points."""
    return inside(points, queries).groupBy("qid").agg(F.hll_sketch_estimate(F.hll_sketch_agg("traj_id", F.lit(12))).alias("n_traj"))


def leaf_sketches(points: DataFrame) -> DataFrame:
    """A sketch of each leaf's trajectories: they merge, unlike counts."""
    return points.groupBy("leaf_no").agg(F.hll_sketch_agg("traj_id", F.lit(12)).alias("sketch"))


def merged_sketches(sketches: DataFrame, cover: DataFrame) -> DataFrame:
    """Distinct trajectories of each query's covered leaves from their sketches."""
    return sketches.join(cover, "leaf_no").groupBy("qid").agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("n_traj"))
