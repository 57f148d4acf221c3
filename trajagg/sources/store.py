"""Leaf-clustered storage: points and pairs by leaf in blocks, postings by trajectory, and reads of chosen leaves that skip the rest.

A block is a run of leaves; files are partitioned by block and sorted by leaf inside.  A bare join on ``leaf_no`` would read everything, so reads of a few
leaves put the numbers into the filter as literals (row groups and partitions are pruned), and reads of very many join a small table that
carries a filter, so that dynamic pruning on ``block`` fires.
"""

from __future__ import annotations

import tempfile
import uuid
from contextlib import contextmanager
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.index import Indexed, catalog_of

LITERALS = 10_000  # leaves named in a filter
SEND = 1_000_000  # trajectory ids (8 bytes) that are sent to every executor


def scratch(spark: SparkSession, tag: str) -> str:
    """A fresh folder under ``spark.checkpoint.dir``; on a local master that names none (tests), a temporary one."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        folder = "file://" + tempfile.mkdtemp(prefix="trajagg-store-")
    return f"{folder.rstrip('/')}/{tag}-{uuid.uuid4().hex}"


def remove(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


@dataclass
class Settled:
    """Rows computed once: ``frame`` reads them; ``table`` holds them on the driver where they are few."""

    frame: DataFrame
    table: pa.Table | None


def settled(df: DataFrame, limit: int = LITERALS) -> Settled:
    """``df`` computed once: up to ``limit`` rows as a local relation, more as a scratch table."""
    spark = df.sparkSession
    table = df.limit(limit + 1).toArrow()
    if table.num_rows <= limit:
        return Settled(spark.createDataFrame(table, df.schema), table)
    path = scratch(spark, "settled")
    df.write.parquet(path)
    return Settled(spark.read.schema(df.schema).parquet(path), None)


@contextmanager
def nothing_sent(spark: SparkSession):
    """What is computed inside sends only what its plan says (``broadcast``) through the driver: small files may hold tables that are large in memory."""
    key = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(key)
    spark.conf.set(key, "-1")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def _by_block(df: DataFrame, path: str, **options) -> None:
    rows = df.repartition("block").sortWithinPartitions("block", "leaf_no")
    rows.write.mode("overwrite").options(**options).partitionBy("block").parquet(path)


def _by_trajectory(pairs: DataFrame, path: str, mode: str) -> None:
    """Postings in ranges of trajectories (a trajectory of very many leaves may span files), sorted, so that files and row groups can be skipped."""
    rows = pairs.select("traj_id", "leaf_no").repartitionByRange("traj_id", "leaf_no").sortWithinPartitions("traj_id", "leaf_no")
    rows.write.mode(mode).parquet(path)


def write(indexed: Indexed, path: str, leaves_per_block: int = 64, catalog_keys: tuple[str, ...] = ("d", "px", "py", "slot")) -> None:
    """Points, members, catalog (by leaf) and postings (by trajectory) under ``path``.  The index is built once, for the points."""
    spark = indexed.points.sparkSession
    block = F.expr(f"leaf_no div {leaves_per_block}").alias("block")
    _by_block(indexed.points.select("*", block), f"{path}/points")
    points = spark.read.parquet(f"{path}/points").drop("block")
    _by_block(points.select("leaf_no", "traj_id").distinct().select("*", block), f"{path}/members")
    catalog_of(points, [k for k in catalog_keys if k in points.columns]).select("*", block).write.mode("overwrite").parquet(f"{path}/catalog")
    _by_trajectory(spark.read.parquet(f"{path}/members"), f"{path}/postings", "overwrite")


def read(spark: SparkSession, path: str) -> Indexed:
    table = lambda name: spark.read.parquet(f"{path}/{name}").drop("block")
    return Indexed(table("points"), spark.read.parquet(f"{path}/catalog"), table("members"), path)


def read_leaves(spark: SparkSession, path: str, leaves: Settled, part: str = "members") -> DataFrame:
    """The rows of the wanted leaves (leaf_no, block) only."""
    rows = spark.read.parquet(f"{path}/{part}")
    if leaves.table is not None:
        blocks, numbers = (sorted(set(leaves.table.column(c).to_pylist())) for c in ("block", "leaf_no"))
        return rows.filter(F.col("block").isin(blocks) & F.col("leaf_no").isin(numbers)).drop("block")
    marked = leaves.frame.select("block", "leaf_no").distinct().withColumn("drawn", F.lit(1)).filter("drawn = 1")
    return rows.join(marked.select("block", "leaf_no"), ["block", "leaf_no"], "left_semi").drop("block")


def read_postings(spark: SparkSession, path: str, touched: DataFrame, most: int | None) -> DataFrame:
    """The postings of the touched trajectories (traj_id), of which there are ``most`` at most; few are sent out, so that no posting is shuffled."""
    postings = spark.read.parquet(f"{path}/postings")
    return postings.join(F.broadcast(touched) if most is not None and most <= SEND else touched, "traj_id", "left_semi")


def append(points: DataFrame, path: str, leaves_per_block: int = 64) -> None:
    """New points that have their ``leaf_no``, added to all tables.

    Points and new postings are added as files.  Pairs are merged as a set in the blocks touched, the catalog's counts and extents of the leaves touched are renewed
    from those, and leaves that had no points come in.  What is written over is computed to a scratch table before."""
    spark = points.sparkSession
    where = scratch(spark, "append")
    catalog = spark.read.parquet(f"{path}/catalog")
    stored = spark.read.parquet(f"{path}/points")
    points.withColumn("block", F.expr(f"leaf_no div {leaves_per_block}")).select(*stored.columns).write.parquet(f"{where}/points")
    fresh = spark.read.parquet(f"{where}/points")
    blocks = F.broadcast(fresh.select("block").distinct().withColumn("hit", F.lit(1)).filter("hit = 1").select("block"))  # a number for each block

    own = fresh.select("leaf_no", "traj_id", "block").distinct()
    held = spark.read.parquet(f"{path}/members")
    own.join(held.join(blocks, "block", "left_semi"), ["leaf_no", "traj_id", "block"], "left_anti").write.parquet(f"{where}/pairs")
    pairs = spark.read.parquet(f"{where}/pairs")
    held.join(blocks, "block", "left_semi").select("leaf_no", "traj_id", "block").unionByName(pairs).write.parquet(f"{where}/members")
    members = spark.read.parquet(f"{where}/members")

    keys = [c for c in catalog.columns if c in ("d", "px", "py", "slot", "block")]
    box = [f(c).alias(f"{c.removesuffix('_us')}_{n}") for c in ("x", "y", "t_us") for f, n in ((F.min, "lo"), (F.max, "hi"))]
    more = fresh.groupBy("leaf_no", *keys).agg(F.count("*").alias("n_points"), F.lit(0).cast("long").alias("n_traj"), *box)
    both = catalog.unionByName(more).groupBy("leaf_no", *keys).agg(
        F.sum("n_points").alias("n_points"), F.max("n_traj").alias("n_traj"),
        *(f(f"{c}_{n}").alias(f"{c}_{n}") for c in ("x", "y", "t") for f, n in ((F.min, "lo"), (F.max, "hi"))),
    )
    counts = members.groupBy("leaf_no").agg(F.count("*").alias("counted"))
    both.join(counts, "leaf_no", "left").withColumn("n_traj", F.coalesce("counted", "n_traj")).select(*catalog.columns).write.parquet(f"{where}/catalog")

    fresh.sortWithinPartitions("block", "leaf_no").write.mode("append").partitionBy("block").parquet(f"{path}/points")
    _by_block(members, f"{path}/members", partitionOverwriteMode="dynamic")
    _by_trajectory(pairs, f"{path}/postings", "append")
    spark.read.parquet(f"{where}/catalog").write.mode("overwrite").parquet(f"{path}/catalog")
    remove(spark, where)
