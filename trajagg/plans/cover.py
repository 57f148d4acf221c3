"""Queries as data, the leaves they cover, and how often trajectories visit those.

A query is a half-open space-time box with ranges over trajectory attributes and lists of values that they may have; a set of queries is a DataFrame made on the driver, so it is small by construction and may be
broadcast.  ``boundary="cover"`` counts a leaf that the box touches as a whole; ``"clip"`` counts the points inside the box only.  Estimators, exact answers
and visit counts all take their membership from ``pairs``, so like is compared with like.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .index import Indexed

SCHEMA = "qid int, x_lo double, x_hi double, y_lo double, y_hi double, t_lo long, t_hi long, ranges array<struct<attr:string,lo:double,hi:double>>, members array<struct<attr:string,among:array<string>>>, eps double, alpha double"


@dataclass(frozen=True)
class Query:
    qid: int
    x: tuple[float, float]
    y: tuple[float, float]
    t: tuple[int, int]
    ranges: Sequence[tuple[str, float, float]] = field(default=())
    members: Sequence[tuple[str, Sequence[str]]] = field(default=())  # attribute and the values that it may have
    eps: float | None = None  # wanted: within eps of the count ...
    alpha: float | None = None  # ... but for this probability

    def row(self):
        return (self.qid, *map(float, self.x), *map(float, self.y), *self.t, [tuple(r) for r in self.ranges], [(a, list(v)) for a, v in self.members], self.eps, self.alpha)


def queries_df(spark: SparkSession, queries: Sequence[Query]) -> DataFrame:
    if len({q.qid for q in queries}) != len(queries):
        raise ValueError("query ids repeat")
    return spark.createDataFrame([q.row() for q in queries], SCHEMA)


def covered(catalog: DataFrame, queries: DataFrame) -> DataFrame:
    """``qid, leaf_no, whole``: leaves whose tight extent meets a query's box; ``whole`` if it lies inside."""
    c, q = catalog, F.broadcast(queries.select("qid", *(F.col(x).alias(f"q_{x}") for x in ("x_lo", "x_hi", "y_lo", "y_hi", "t_lo", "t_hi"))))
    meets = (c.x_lo < F.col("q_x_hi")) & (c.x_hi >= F.col("q_x_lo")) & (c.y_lo < F.col("q_y_hi")) & (c.y_hi >= F.col("q_y_lo")) & (c.t_lo < F.col("q_t_hi")) & (c.t_hi >= F.col("q_t_lo"))
    whole = (c.x_lo >= F.col("q_x_lo")) & (c.x_hi < F.col("q_x_hi")) & (c.y_lo >= F.col("q_y_lo")) & (c.y_hi < F.col("q_y_hi")) & (c.t_lo >= F.col("q_t_lo")) & (c.t_hi < F.col("q_t_hi"))
    return c.join(q, meets).select("qid", "leaf_no", whole.alias("whole"))


def sizes(cover: DataFrame) -> DataFrame:
    """``qid, n``: covered leaves of each query that covers any."""
    return cover.groupBy("qid").agg(F.count("*").alias("n"))


def inside(points: DataFrame, queries: DataFrame) -> DataFrame:
    """Points with the queries whose box holds them."""
    q = F.broadcast(queries)
    return points.join(q, (F.col("x") >= F.col("x_lo")) & (F.col("x") < F.col("x_hi")) & (F.col("y") >= F.col("y_lo")) & (F.col("y") < F.col("y_hi")) & (F.col("t_us") >= F.col("t_lo")) & (F.col("t_us") < F.col("t_hi")))


def pairs(indexed: Indexed, queries: DataFrame, cover: DataFrame, boundary: str = "cover") -> DataFrame:
    """``qid, leaf_no, traj_id``: the trajectories of covered leaves."""
    if boundary == "cover":
        return indexed.members.join(cover.select("qid", "leaf_no"), "leaf_no").select("qid", "leaf_no", "traj_id")
    return inside(indexed.points, queries).select("qid", "leaf_no", "traj_id").distinct()


def visits(pair_rows: DataFrame) -> DataFrame:
    """``qid, traj_id, k``: covered leaves that a trajectory visits."""
    return pair_rows.groupBy("qid", "traj_id").agg(F.count("*").alias("k"))


def array_visits(postings: DataFrame, cover: DataFrame) -> DataFrame:
    """The same from postings as arrays, for covers that fit in one array a query."""
    c = cover.groupBy("qid").agg(F.collect_set("leaf_no").alias("leaves"))
    both = postings.crossJoin(F.broadcast(c.withColumnRenamed("leaves", "covered")))
    return both.select("qid", "traj_id", F.size(F.array_intersect("leaves", "covered")).cast("long").alias("k")).filter("k > 0")


def postings_array(members: DataFrame) -> DataFrame:
    return members.groupBy("traj_id").agg(F.array_sort(F.collect_set("leaf_no")).alias("leaves"))


def postings_bitmap(members: DataFrame) -> DataFrame:
    """``traj_id, bucket, bits``: postings as bitmaps of 32,768 leaves each."""
    return members.groupBy("traj_id", F.bitmap_bucket_number(F.col("leaf_no")).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("leaf_no"))).alias("bits"))


def matching(seen: DataFrame, attr_maps: DataFrame, queries: DataFrame) -> DataFrame:
    """The rows of ``seen`` (qid, traj_id, ...) whose trajectories satisfy their query's ranges (bounds included) and member lists, with ``attrs`` and ``tags``.
    Attributes are looked up for the trajectories seen only, each with the queries that saw it."""
    ranges = F.forall("ranges", lambda r: F.coalesce(F.try_element_at(F.col("attrs"), r["attr"]).between(r["lo"], r["hi"]), F.lit(False)))
    members = F.forall("members", lambda m: F.coalesce(F.array_contains(m["among"], F.try_element_at(F.col("tags"), m["attr"])), F.lit(False)))
    limits = F.broadcast(queries.select("qid", "ranges", "members"))
    if "tags" not in attr_maps.columns:
        attr_maps = attr_maps.withColumn("tags", F.lit(None).cast("map<string,string>"))
    return seen.join(attr_maps, "traj_id").join(limits, "qid").filter(ranges & members).drop("ranges", "members")
