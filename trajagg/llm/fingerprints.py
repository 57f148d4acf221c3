"""Document fingerprints: a threshold-scaled sketch of word shingles.

A sketch keeps every distinct shingle hash below ``2**64 * FRACTION``.  As the threshold is the same for all texts, sketches of any two
texts can be compared, however unequal their lengths, and merged by union; the share of a's kept hashes that b
also keeps estimates the containment of a in b, the same over the union estimates the Jaccard similarity.

A fingerprint is the kept hashes, ascending, as eight hexadecimal digits each (the 32 bits below those that the threshold forces to zero), so
equal texts have equal fingerprints and ``likeness`` works on the strings alone.  A text whose sketch is empty (no shingle under the threshold) is
like another with an empty sketch only, and only then if both fingerprints carry the same mark (``-`` and the smallest hash).

``with_next``: each text is compared with the next by id.  Ids are cut into ranges at approximate quantiles, one task walks a range in order,
and the first text of each range is sent to the range before it too.  Texts are shuffled once.

Edge cases: a null text counts as empty; a text without words has the empty set and the mark ``-``; rows of one id stand in text order; a single row is its own
next; null ids come last; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import json

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, shuffle_partitions, sliced
from .hashing import U, text_shingles

SHINGLE, SCALE_BITS = 5, 2  # one hash in 2**SCALE_BITS is kept


def sketch(hashes: np.ndarray, scale_bits: int = SCALE_BITS) -> np.ndarray:
    """The kept hashes as 32-bit numbers, ascending; where none is kept, the smallest hash alone is marked by ``fingerprint``."""
    kept = hashes[hashes < U(1 << (64 - scale_bits))]
    return np.unique((kept >> U(32 - scale_bits)).astype(np.uint32))


def fingerprint(hashes: np.ndarray, scale_bits: int = SCALE_BITS) -> str:
    kept = sketch(hashes, scale_bits)
    if len(kept):
        return kept.astype(">u4").tobytes().hex()
    return "-" + (f"{int(hashes.min()):016x}" if len(hashes) else "")


def kept_hashes(mark: str) -> np.ndarray:
    return np.zeros(0, ">u4") if mark.startswith("-") else np.frombuffer(bytes.fromhex(mark), ">u4")


def likeness(a: str, b: str) -> float:
    """Estimated Jaccard similarity of two fingerprints."""
    if a == b:
        return 1.0
    x, y = kept_hashes(a), kept_hashes(b)
    if not len(x) or not len(y):
        return 0.0
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both / (len(x) + len(y) - both)


def containment(a: str, b: str) -> float:
    """Estimated share of a's shingles that b has."""
    if a == b:
        return 1.0
    x = kept_hashes(a)
    return len(np.intersect1d(x, kept_hashes(b), assume_unique=True)) / len(x) if len(x) else 0.0


def merge(a: str, b: str) -> str:
    """The fingerprint of the union of two shingle sets."""
    x = np.union1d(kept_hashes(a), kept_hashes(b))
    return x.astype(">u4").tobytes().hex() if len(x) else min(a, b, key=lambda m: (len(m) == 1, m))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, scale_bits: int = SCALE_BITS) -> DataFrame:
    """``id, fingerprint`` for each row, without a shuffle."""

    def run(batches):
        for b in sliced(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([fingerprint(h, scale_bits) for h in text_shingles(b.column(1), shingle)], pa.string())], ["id", "fingerprint"])

    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, f"id {rows.schema['id'].dataType.simpleString()}, fingerprint string").withColumnRenamed("id", id_col)


def edited(text: str, following: str) -> str:
    """The last quarter of the code points replaced by the first as many of the following text."""
    q = len(text) // 4
    return text[: len(text) - q] + following[:q]


def range_of(value, bounds: list[int]):
    """How many of the ascending ``bounds`` are at most ``value``: a two-level search in literal arrays."""
    if not bounds:
        return F.lit(0)
    g = int(len(bounds) ** 0.5) + 1
    groups = [bounds[k : k + g] for k in range(0, len(bounds), g)]
    tops = F.from_json(F.lit(json.dumps([x[0] for x in groups])), "array<bigint>")
    fine = F.from_json(F.lit(json.dumps(groups)), "array<array<bigint>>")
    above = F.size(F.filter(tops, lambda b: b <= value))
    return F.when(above == 0, F.lit(0)).otherwise((above - 1) * g + F.size(F.filter(F.get(fine, above - 1), lambda b: b <= value)))


def with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next`` for each row."""
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    parts = 4 * shuffle_partitions(docs.sparkSession)
    cuts = rows.select(F.percentile_approx("id", F.array(*(F.lit(k / parts) for k in range(1, parts))), F.lit(100_000))).first()[0] or []
    hot = {a for a, b in zip(cuts, cuts[1:]) if a == b}  # an id that fills a range gets one of its own, cut by text hash; so do null ids
    bounds = sorted(set(cuts) | {v + 1 for v in hot})
    part = F.when(F.col("id").isNull(), F.lit(len(bounds) + 1)).otherwise(range_of(F.col("id"), bounds))
    fine = F.col("id").isNull() | F.col("id").isin(sorted(hot))
    rows = rows.withColumn("th", F.xxhash64("text")).withColumn("part", (part * 64 + F.when(fine, F.shiftrightunsigned("th", 58)).otherwise(0)).cast("int"))
    first_row = F.min(F.struct(F.col("id").alias("head"), F.shiftrightunsigned("th", 1).alias("u"), F.col("th").alias("head_th"))).alias("h")
    heads = rows.groupBy("part").agg(first_row).select("part", "h.*").orderBy("part").collect()  # a row for each range
    if not heads:
        turn = {}
    else:
        turn = {heads[k]["part"]: heads[(k + 1) % len(heads)] for k in range(len(heads))}
    leads = docs.sparkSession.createDataFrame([(p, h["part"], h["head"], h["head_th"]) for p, h in turn.items()], "to int, of int, head long, head_th long")
    first = rows.join(F.broadcast(leads), (F.col("part") == F.col("of")) & F.col("id").eqNullSafe(F.col("head")) & (F.col("th") == F.col("head_th")))
    first = first.groupBy("to", "head", "head_th").agg(F.min("text").alias("text")).select(F.col("head").alias("id"), "text", F.col("head_th").alias("th"), F.col("to").alias("part"), F.lit(1).alias("lead"))
    order = ["part", "lead", F.col("id").asc_nulls_last(), F.shiftrightunsigned("th", 1), "th", "text"]
    dealt = rows.withColumn("lead", F.lit(0)).unionByName(first).repartition(parts, "part").sortWithinPartitions(*order).select("id", "text", "part", "lead")

    def walk(batches):
        names = ["id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        out: list = []
        prev = None  # (id, text, fingerprint, part)

        def flush():
            nonlocal out
            full, out = out, []
            marks = [fingerprint(h) for h in text_shingles(pa.array([e for _, _, e, _, _ in full], pa.large_string()), SHINGLE)]
            cols = list(zip(*((i, len(t), hashlib.sha256(e.encode()).hexdigest(), f, m, likeness(f, m), likeness(f, g)) for (i, t, e, f, g), m in zip(full, marks, strict=True)), strict=True))
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)

        for b in sliced(batches):
            if not b.num_rows:
                continue
            marks = [fingerprint(h) for h in text_shingles(b.column(1), SHINGLE)]
            for i, t, p, lead, m in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), marks, strict=True):
                if prev is not None and prev[3] == p:
                    out.append((prev[0], prev[1], edited(prev[1], t), prev[2], m))
                prev = None if lead else (i, t, m, p)
            if out:
                yield flush()

    made = dealt.mapInArrow(walk, "id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
    return made.withColumnRenamed("id", id_col)


def op4_fingerprints(spark, sf_dir):
    return with_next(documents(spark, sf_dir))
