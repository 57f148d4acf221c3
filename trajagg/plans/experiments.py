"""The experiments: accuracy from materialised leaf values, cost from the true path."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.budget import required_budget
from ..sources import store
from ..sources.mappings import MAPPINGS
from . import attributes, cover, metrics, sampling, workload
from .index import Indexed, QuadTimeIndex

DAY = 86_400_000_000
#: cell_cap, slot_cap of the three granularities, coarse to fine
GRAINS = {"user_events": ((400, 160), (400, 80), (400, 40)), "customer_items": ((2000, 100), (1000, 48), (1000, 27)), "order_items": ((2000, 100), (1000, 48), (1000, 27))}


class Experiment:
    """``doublings``: the stored points are doubled so many times, for leaves that take long to read: answers stay, exhaustive reads grow."""

    def __init__(self, spark: SparkSession, sf_dir: str, mapping: str = "user_events", grain: int = 1, doublings: int = 0):
        read, self.domain = MAPPINGS[mapping]
        cell, slot = GRAINS[mapping][grain]
        bucket = 2_531_250_000 if mapping == "user_events" else DAY
        self.spark, self.doublings, self.points = spark, doublings, read(spark, sf_dir)
        self.indexed = QuadTimeIndex(6 if mapping == "user_events" else 8, cell, slot, bucket).build(self.points, self.domain)
        self.maps = attributes.as_map(attributes.trajectory_attributes(self.points))

    def stored(self) -> Experiment:
        """Write the index to leaf-clustered tables and go on from those."""
        path = store.scratch(self.spark, "experiment")
        store.write(self.indexed, path, leaves_per_block=256)
        for _ in range(self.doublings):
            self.spark.read.parquet(f"{path}/points").sortWithinPartitions("block", "leaf_no").write.mode("append").partitionBy("block").parquet(f"{path}/points")
        self.indexed = store.read(self.spark, path)
        self.maps.write.parquet(f"{path}/maps")
        self.maps = self.spark.read.parquet(f"{path}/maps")
        return self

    def discard(self) -> None:
        store.remove(self.spark, self.indexed.path)

    def parts(self, specs):
        q = cover.queries_df(self.spark, specs)
        c = cover.covered(self.indexed.catalog, q)
        return q, c, cover.sizes(c)

    def single_accuracy(self, count: int = 20, reps: int = 200, side: float = 0.9) -> DataFrame:
        """``qid, rep, ratio, budget, n_traj, true_n, err`` of single leaf sampling over the ratio grid."""
        q, c, n = self.parts(workload.single_queries(self.domain, count, side))
        values = sampling.leaf_values(self.indexed, q, c, self.maps).cache()
        truth = sampling.leaf_identity(values)
        most = n.withColumn("budget", sampling.per_mille(F.col("n"), workload.RATIOS[-1]))
        return metrics.relative_error(sampling.sweep(sampling.draw_leaves(c, most, 3, reps), values, n, list(workload.RATIOS)), truth)

    def shared_accuracy(self, sets: int = 5, reps: int = 200) -> DataFrame:
        """``method, ratio, place, qid, rep, err``: the queries of three-query sets by themselves and together over the ratio grid; ``place``: 1 to 3 in the set."""
        out, ratios = None, list(workload.RATIOS)
        for specs in workload.query_sets(self.domain, sets):
            q, c, n = self.parts(specs)
            values = sampling.leaf_values(self.indexed, q, c, self.maps).cache()
            truth = sampling.leaf_identity(values)
            most = n.withColumn("budget", sampling.per_mille(F.col("n"), ratios[-1]))
            one = sampling.sweep(sampling.draw_leaves(c, most, 3, reps), values, n, ratios).select("ratio", "qid", "rep", "n_traj", F.lit("independent").alias("method"))
            two = sampling.shared_sweep(sampling.signatures(c), n, values, ratios, 3, reps).select("ratio", "qid", "rep", "n_traj", F.lit("shared").alias("method"))
            both = metrics.relative_error(one.unionByName(two), truth).select("method", "ratio", ((F.col("qid") - 1) % 3 + 1).alias("place"), "qid", "rep", "err")
            out = both if out is None else out.unionByName(both)
        return out

    def exhaustive(self, q, c) -> DataFrame:
        """The exhaustive answer scans the covered leaves' points."""
        return sampling.exact(Indexed(self.indexed.points, self.indexed.catalog), q, c, self.maps)

    def single_times(self, ratios=(1, 16, 256), side: float = 0.9) -> dict[str, float]:
        """Seconds of the exhaustive answer over points and of sampling, each reading what it must."""
        q, c, n = self.parts(workload.single_queries(self.domain, 1, side))
        took = {"exhaustive": metrics.seconds(lambda: self.exhaustive(q, c)), "exhaustive_postings": metrics.seconds(lambda: sampling.exact_from_postings(self.indexed.members, c))}
        for x in ratios:
            b = n.withColumn("budget", sampling.per_mille(F.col("n"), x))
            took[f"single_{x}"] = metrics.seconds(lambda b=b: sampling.estimate(self.indexed, q, c, self.maps, b, 3))
        return took

    def shared_times(self, ratios=(16,)) -> dict[str, float]:
        """Seconds for one three-query set: exhaustive, each query by itself, one after the other, and together."""
        specs = workload.query_sets(self.domain, 1)[0]
        q, c, n = self.parts(specs)
        took = {"exhaustive": metrics.seconds(lambda: self.exhaustive(q, c))}
        for x in ratios:
            b = n.withColumn("budget", sampling.per_mille(F.col("n"), x))
            alone = [self.parts([one]) for one in specs]

            def each(alone=alone, x=x):
                return [sampling.estimate(self.indexed, oq, oc, self.maps, on.withColumn("budget", sampling.per_mille(F.col("n"), x)), 3) for oq, oc, on in alone]

            took[f"independent_{x}"] = metrics.seconds(each)
            took[f"shared_{x}"] = metrics.seconds(lambda b=b: sampling.estimate_shared(self.indexed, q, c, self.maps, b, 3))
        return took

    def search_costs(self, ratios=(1, 16, 256), side: float = 0.9) -> dict[str, dict]:
        """What the plans read (files, bytes, rows of each table): the exhaustive answer, and sampling."""
        q, c, n = self.parts(workload.single_queries(self.domain, 1, side))
        cost = {"exhaustive": metrics.physical_cost(self.exhaustive(q, c))}
        for x in ratios:
            b = n.withColumn("budget", sampling.per_mille(F.col("n"), x))
            cost[f"single_{x}"] = metrics.physical_cost(sampling.estimate(self.indexed, q, c, self.maps, b, 3))
        return cost

    def guarantee(self, eps_share: float = 0.1, alpha: float = 0.05, reps: int = 200) -> dict[str, float]:
        """Share of repetitions that miss ``eps_share`` of the true count at the guaranteed budget, for a box over part of the domain.  The budget takes the fullest
        covered leaf as its bound, which the catalog knows."""
        d = self.domain
        q, c, n = self.parts([cover.Query(1, (d.x0 + 0.15 * (d.x1 - d.x0), d.x0 + 0.6 * (d.x1 - d.x0)), (d.y0, d.y0 + 0.8 * (d.y1 - d.y0)), (d.t0, d.t1))])
        values = sampling.leaf_values(self.indexed, q, c, self.maps).cache()
        truth = sampling.leaf_identity(values)
        count, leaves = truth.first()["n_traj"], n.first()["n"]
        delta = c.join(self.indexed.catalog, "leaf_no").agg(F.max("n_traj")).first()[0]
        budget = required_budget(leaves, delta, eps_share * count, alpha)
        b = n.withColumn("budget", F.lit(budget).cast("long"))
        missed = metrics.coverage(sampling.estimates(sampling.draw_leaves(c, b, 3, reps), values, b), truth, F.lit(eps_share * count)).first()["violations"]
        return {"n": leaves, "budget": budget, "missed": missed, "alpha": alpha}
