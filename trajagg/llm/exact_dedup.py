"""Exact deduplication by deterministic block naming.

A normalised text is cut into blocks of ``block_bytes`` UTF-8 bytes.  Distinct blocks are sorted and numbered, so a
block's integer name stands for its content alone; adjacent names are then paired, the distinct pairs sorted and
numbered in turn, until one name is left for each document.  Two documents share (number of blocks, last name) if
and only if their texts are equal: names are never hashes.

How the volume stays small: the sort order of blocks is (64-bit hash, content).  Only the *distinct* blocks are
shuffled with their bytes (after a map-side combine, so a text held by a third of all rows travels once per task),
and only to find hashes shared by different blocks.  Such blocks are ranked by content; all others have rank 0.
(hash, rank) is then exactly a block's place in that order, and the numbering itself moves numbers only.

Every step is a DataFrame operation on the JVM.  The driver keeps two counters (the longest document, and whether any
hash was shared); each level is a table in the shared folder, so a lost executor costs one level at most.

Edge cases: a null text counts as empty; an empty text is one empty block, so empty texts are one group; repeated rows
are rows of their own in ``group_size`` and all rows with the smallest id are kept; a null id never becomes the
``keep_id`` of a group that has another; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACE, by_row, documents, shuffle_partitions, stored, without

BLOCK_BYTES = 4096


def normalised(text):
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE, " ")


def number(pairs: DataFrame, first: str, second: str) -> DataFrame:
    """Integer names for the distinct (first, second): rank within one of P residue classes, times P, plus the class."""
    buckets = 4 * shuffle_partitions(pairs.sparkSession)
    bucket = F.pmod(F.xxhash64(first, second), F.lit(buckets))
    order = Window.partitionBy("bucket").orderBy(first, second)
    return (
        pairs.select(first, second).distinct().withColumn("bucket", bucket)
        .select(first, second, ((F.row_number().over(order) - 1).cast("long") * buckets + F.col("bucket")).alias("name"))
    )


def identities(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = BLOCK_BYTES, hash_bits: int = 64) -> DataFrame:
    """One row per document row: ``id, sha, n, name``.  ``hash_bits`` below 64 forces shared hashes, for tests."""
    base = docs.select(F.col(id_col).alias("id"), normalised(F.col(text_col)).alias("norm")).select(
        "id", F.sha2("norm", 256).alias("sha"), F.col("norm").cast("binary").alias("bytes")
    )
    n = F.greatest(F.lit(1), F.ceil(F.octet_length("bytes") / F.lit(block_bytes))).cast("int")
    cut = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.substring(F.col("bytes"), i * block_bytes + 1, F.lit(block_bytes)))
    blocks = base.select("id", "sha", n.alias("n"), F.posexplode(cut).alias("pos", "block"))
    h = F.xxhash64("block") if hash_bits >= 64 else F.pmod(F.xxhash64("block"), F.lit(1 << hash_bits))
    blocks = blocks.withColumn("h", h)

    shared = stored(blocks.select("h", "block").distinct().groupBy("h").agg(F.count("*").alias("c")).filter("c > 1").select("h"), "names-shared")
    if shared.isEmpty():
        placed = blocks.withColumn("r", F.lit(0))
    else:
        ranks = (
            blocks.join(shared, "h", "left_semi").select("h", "block").distinct()
            .select("h", "block", F.row_number().over(Window.partitionBy("h").orderBy("block")).alias("r"))
        )
        placed = blocks.join(ranks, ["h", "block"], "left").withColumn("r", F.coalesce("r", F.lit(0)))
    level = stored(placed.select("id", "sha", "n", "pos", "h", "r"), "names-blocks")

    named = level.join(number(level, "h", "r"), ["h", "r"]).select("id", "sha", "n", F.col("n").alias("left"), "pos", "name")
    level = stored(named, "names-level")
    rows = level.filter("pos = 0").select("id", "sha", "n", "name")
    longest = level.agg(F.max("n")).first()[0] or 1
    done = []
    while longest > 1:
        pairs = level.filter("left > 1").groupBy("id", "sha", "n", "left", F.shiftright("pos", 1).alias("at")).agg(
            F.max(F.when(F.col("pos") % 2 == 0, F.col("name"))).alias("a"),
            F.coalesce(F.max(F.when(F.col("pos") % 2 == 1, F.col("name"))), F.lit(-1).cast("long")).alias("b"),
        )
        pairs = stored(pairs, "names-pairs")
        level = pairs.join(number(pairs, "a", "b"), ["a", "b"]).select(
            "id", "sha", "n", F.shiftright(F.col("left") + 1, 1).alias("left"), F.col("at").alias("pos"), "name"
        )
        level = stored(level, "names-level")
        done.append(level.filter("left = 1").select("id", "sha", F.col("name").alias("last")))
        longest = (longest + 1) // 2
    if not done:
        return rows
    whole = reduce(DataFrame.unionByName, done).withColumnRenamed("id", "id2").withColumnRenamed("sha", "sha2")
    return (
        rows.join(whole, (F.col("sha") == F.col("sha2")) & F.col("id").eqNullSafe(F.col("id2")), "left")
        .select("id", "sha", "n", F.coalesce("last", "name").alias("name"))
    )


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """``doc_id, keep_id, group_size, kept, text_sha256`` for every row of ``docs``."""
    rows = stored(identities(docs, id_col, text_col, **how), "names-rows")
    # a table of its own: then the join's exchange serves the join alone, and Spark can split a very large group's partition
    groups = stored(rows.groupBy("n", "name").agg(F.min("id").alias("keep_id"), F.count("*").alias("group_size")), "names-groups")
    return rows.join(groups, ["n", "name"]).select(
        F.col("id").alias(id_col), "keep_id", "group_size", F.col("id").eqNullSafe(F.col("keep_id")).alias("kept"), F.col("sha").alias("text_sha256")
    )


def drop_exact_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the rows that lose to an equal text of smaller id; all columns stay.  Of rows that repeat, one stays."""
    return by_row(docs, id_col, lambda rows, key: without(rows, exact_groups(rows, key, text_col).filter(~F.col("kept")).select(key), key))


def op8_exact_dedup(spark, sf_dir):
    return exact_groups(documents(spark, sf_dir))


ORACLE = r"""
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = min(doc_id) OVER w AS kept, sha256(norm) AS text_sha256
FROM (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS norm FROM documents)
WINDOW w AS (PARTITION BY norm)
"""
