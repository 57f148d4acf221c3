"""MinHash near-deduplication with compressed registers.

1. One pass over the texts makes each set of distinct k-word shingles into ``BUCKETS`` registers of 16 bits: the smallest hash of a bucket as
   its leading-zero count (6 bits) and the ``MANTISSA`` bits after its leading one.  Set size and the SHA-256 of the whole sorted set go with it.
2. Rows with equal sets (by that digest of the full set) are one class, held by its smallest id; copies are never paired.
3. Registers of classes are cut into ``BANDS`` bands of ``BAND`` registers (empty ones borrow from another bucket in a fixed pseudo-random order, so every
   register agrees with probability J).  At J = 0.85 a pair shares no band with probability 4e-7, at 0.8 with 5e-5.
4. Classes that share a band are candidates.  Pairs inside a band group are not all written out: each round takes one pivot for a group and pairs it with
   the members of other components, so a round is linear in the rows.  Candidates pass a size bound and the collision-corrected Jaccard estimate
   of their registers (kept down to where a pair at the limit falls with probability 2**-MISS_BITS), then the exact test on full shingle sets.
5. Links are joined into components; groups that are one component are settled.  What is left after ``ROUNDS`` rounds is finished by size.  In groups of up to
   ``BLOCK`` members, members are compared with those of other components by their registers, and only in the first band that a pair shares; members
   with a likely partner are tested on full sets, which gives out one link for each two components that it joins, not one for each pair.
6. Larger groups (a band that very many unlike texts share) are cut finer: their members meet again in the groups that share one band more, any of their
   other bands, and steps 4 and 5 follow.  A pair at J = 0.85 that shares one band shares no second with probability 8e-7, so each member is written out
   once for each band and never for each pair.  After ``LEVELS`` levels (groups that share four bands, unlike and still larger) pairs of blocks are compared.
7. Bands find nearly every link, not every one: the rest is exact.  Each set is put in one order of all shingles, rare ones first, and only its first
   n - ceil(percent * n / 100) + 1 are looked at: two sets at the limit share one of these, whatever the order.  Classes of different components that share one go
   through the size bound, the bound by the places of the shared shingle, the registers and the full sets.  What is rare is counted over
   all rows, in ``LISTED`` cells of hashes (a cell's count is that of all its shingles): that sets the cost, never the result.  Counted in a sample, what comes
   in fewer rows than a sample shows would go first, and the groups that share it would grow with the table.

So no link between different texts is lost, but where two shingles have one 64-bit hash or registers fail as seldom as that, and no group is held by one
task.  Tables between steps lie in the shared folder.

Edge cases: null texts and texts without words have an empty set, are linked with nothing and kept; texts of fewer than k words are one shingle; rows that
share an id are one node of the link graph; a row with a null id goes with an equal set that has an id, and stands alone otherwise; an empty table gives an empty result; other columns pass
``drop_near_copies`` unchanged.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .byte_bpe import packed, unpacked
from .common import arrow_rows, by_row, discard, documents, sendable, shuffle_partitions, sliced, stored, tidy, tidy_driver, without
from .components import components
from .hashing import U, mix, text_shingles

BUCKETS, MANTISSA, BAND, BANDS, ROUNDS, BLOCK, LEVELS = 128, 10, 5, 25, 2, 2048, 4
MISS_BITS, LISTED, PART = 64, 1 << 22, 1 << 16
ARROW_ROWS, SLICE = 2_000, 1 << 20  # a worker's hashes take some 60 times the bytes of a slice


def registers(hashes: np.ndarray) -> np.ndarray:
    """uint16[BUCKETS] of sorted distinct hashes; 0: empty.  The top 7 bits pick the bucket."""
    out = np.zeros(BUCKETS, np.uint16)
    edge = np.searchsorted(hashes, np.arange(BUCKETS, dtype=U) << U(57))
    full = np.flatnonzero(np.append(edge[1:], len(hashes)) > edge)
    part, power = np.frexp((hashes[edge[full]] & U((1 << 57) - 1)).astype(np.float64) + 1)
    out[full] = ((np.clip(58 - power, 0, 58).astype(np.uint16) + 1) << MANTISSA) | ((part - 0.5) * 2 * (1 << MANTISSA)).astype(np.uint16)
    return out


_order = np.argsort(mix(np.arange(BUCKETS * BUCKETS, dtype=U)).reshape(BUCKETS, BUCKETS), axis=1)


def filled(regs: np.ndarray) -> np.ndarray:
    """Empty registers take the value of the first full bucket in their own fixed order."""
    empty = np.flatnonzero(regs == 0)
    if not len(empty) or len(empty) == BUCKETS:
        return regs
    order = _order[empty]
    pick = order[np.arange(len(empty)), np.argmax(regs[order] != 0, axis=1)]
    out = regs.copy()
    out[empty] = regs[pick]
    return out


def band_keys(regs: np.ndarray) -> np.ndarray:
    """int64[rows, BANDS] of filled registers [rows, BUCKETS]."""
    cells = regs[:, : BANDS * BAND].reshape(len(regs), BANDS, BAND).astype(U)
    acc = np.tile(np.arange(1, BANDS + 1, dtype=U), (len(regs), 1))
    for k in range(BAND):
        acc = mix(acc * U(0x9E3779B97F4A7C15) + cells[:, :, k])
    return acc.view(np.int64)


def estimate(a: np.ndarray, b: np.ndarray, na, nb) -> np.ndarray:
    """Jaccard estimates for rows of registers: equal full registers less the expected chance collisions, over registers full in either."""
    either = ((a != 0) | (b != 0)).sum(axis=-1)
    equal = ((a == b) & (a != 0)).sum(axis=-1)
    ratio = np.asarray(na, float) / np.asarray(nb, float)
    chance = 0.1699 * 2.0 ** -MANTISSA * 4 * ratio / (1 + ratio) ** 2 * np.minimum((a != 0).sum(axis=-1), (b != 0).sum(axis=-1))
    return np.where(either > 0, np.maximum(equal - chance, 0) / np.maximum(either, 1), 0.0)


def crowding(docs: DataFrame, shingle: int, text_col: str) -> np.ndarray:
    """uint16[a power of two]: how many rows hold the shingles of each cell (the lowest bits of a hash), counted over all rows, as a logarithm in steps of 1/2048."""
    cells = 1 << max(LISTED, 1).bit_length() - 1

    def count(batches):
        held, waiting, room = np.zeros(cells, np.uint32), [], 0

        def add():
            at, n = np.unique(np.concatenate(waiting) & U(cells - 1), return_counts=True)
            held[at.astype(np.int64)] += n.astype(np.uint32)

        for b in sliced(batches, most=SLICE):
            waiting += text_shingles(b.column(0), shingle)
            room += b.num_rows and sum(map(len, waiting[-b.num_rows :]))
            if room > SLICE // 4:
                add()
                waiting, room = [], 0
        if waiting:
            add()
        at = np.flatnonzero(held.reshape(-1, min(cells, PART)).any(axis=1))
        for k in at:
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([packed(held.reshape(-1, min(cells, PART))[k])], pa.binary())], ["part", "counts"])
        held = None
        tidy()

    def total(batches):
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for k, raw in zip(*(c.to_pylist() for c in b.columns), strict=True):
                sums[k] = sums.get(k, 0) + unpacked(raw, min(cells, PART)).astype(np.uint64)
        for k, held in sums.items():
            scaled = np.minimum(np.round(np.log2(held + 1.0) * 2048), 65535).astype(np.uint16)
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([pa.compress(scaled.tobytes(), codec="zstd", asbytes=True)], pa.binary())], ["part", "counts"])

    rows = docs.select(F.col(text_col).alias("text")).mapInArrow(count, "part int, counts binary")
    made = rows.repartition("part").mapInArrow(total, "part int, counts binary").toArrow()
    out = np.zeros((-(-cells // PART), min(cells, PART)), np.uint16)
    for k, raw in zip(*(c.to_pylist() for c in made.columns), strict=True):
        out[k] = np.frombuffer(pa.decompress(raw, 2 * out.shape[1], codec="zstd"), np.uint16)
    return out.ravel()


def prefix(hashes: np.ndarray, crowd: np.ndarray, percent: int) -> np.ndarray:
    """The first of a set's shingles in the order of all (by their cells' counts, then by hash), so many that a set at the limit holds one of them among its own first ones."""
    n = len(hashes)
    first = n - -(-n * percent // 100) + 1 if n else 0
    return hashes[np.argsort(crowd[(hashes & U(len(crowd) - 1)).astype(np.int64)], kind="stable")[:first]]


def sketches(docs: DataFrame, shingle: int, percent: int, id_col: str, text_col: str) -> DataFrame:
    """``id, n, f, regs, first``: set size, digest of the whole set, registers and prefix of each row."""
    shared = docs.sparkSession.sparkContext.broadcast(crowding(docs, shingle, text_col))

    def run(batches):
        for b in sliced(batches, most=SLICE):
            sets = text_shingles(b.column(1), shingle)
            whole = [hashlib.sha256(h).digest() for h in sets]
            firsts = [prefix(h, shared.value, percent) for h in sets]
            ends = np.cumsum([0, *map(len, firsts)])
            firsts = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([np.zeros(0, U), *firsts]).view(np.int64)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(h) for h in sets], pa.int64()), pa.array(whole, pa.binary()), pa.array([registers(h).tobytes() for h in sets], pa.binary()), firsts], ["id", "n", "f", "regs", "first"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, n long, f binary, regs binary, first array<bigint>")


def shingle_sets(docs: DataFrame, wanted: DataFrame, shingle: int, id_col: str, text_col: str) -> DataFrame:
    """``id, grams``: the sorted shingle hashes of the wanted ids."""

    def run(batches):
        for b in sliced(batches, most=SLICE):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([h.tobytes() for h in text_shingles(b.column(1), shingle)], pa.binary())], ["id", "grams"])

    wanted = F.broadcast(wanted) if sendable(wanted, "id") else wanted
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).join(wanted, "id", "left_semi")
    return rows.mapInArrow(run, "id long, grams binary")


def keyed(reps: DataFrame) -> DataFrame:
    """``key, rep``: a row for each band of each class."""

    def run(batches):
        for b in sliced(batches, 1024):
            if b.num_rows:
                regs = np.stack([filled(np.frombuffer(r, np.uint16)) for r in b.column(1).to_pylist()])
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(list(band_keys(regs)), pa.list_(pa.int64()))], ["rep", "keys"])

    return reps.select("rep", "regs").mapInArrow(run, "rep long, keys array<bigint>").select(F.explode("keys").alias("key"), "rep")


def likely(pairs: DataFrame, reps: DataFrame, percent: int) -> DataFrame:
    """The distinct pairs (a, b) that pass the size bound and the estimate."""
    def run(batches):
        for b in batches:
            if b.num_rows:
                na, nb = (b.column(k).to_numpy(zero_copy_only=False) for k in (2, 3))
                ra, rb = (np.frombuffer(b"".join(b.column(k).to_pylist()), np.uint16).reshape(-1, BUCKETS) for k in (4, 5))
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], ["a", "b"]).filter(pa.array(pass_mark(ra, rb, na, nb, percent)))

    side = reps.select("rep", "n", "regs")
    joined = pairs.join(side.toDF("a", "na", "ra"), "a").join(side.toDF("b", "nb", "rb"), "b").filter(F.least("na", "nb") * 100 >= F.greatest("na", "nb") * percent)
    return joined.select("a", "b", "na", "nb", "ra", "rb").mapInArrow(run, "a long, b long")


def pass_mark(ra, rb, na, nb, percent):
    """Pairs whose estimate is not so far under the limit (for the registers that are full in either) that one at the limit comes there with probability
    2**-MISS_BITS at most: exp(-2 * registers * distance**2), by Hoeffding's bound."""
    either = np.maximum(((ra != 0) | (rb != 0)).sum(axis=-1), 1)
    return estimate(ra, rb, na, nb) >= percent / 100 - np.sqrt(MISS_BITS * np.log(2) / (2 * either))


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs with 100 * intersection >= percent * union on full sets."""

    def run(batches):
        for b in sliced(batches, 512):
            ok = []
            for x, y in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
                x, y = np.frombuffer(x, U), np.frombuffer(y, U)
                both = len(x) + len(y) - len(np.union1d(x, y))
                ok.append(100 * both >= percent * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], ["a", "b"]).filter(pa.array(ok, pa.bool_()))

    joined = pairs.join(sets.toDF("a", "ga"), "a").join(sets.toDF("b", "gb"), "b")
    return joined.select("a", "b", "ga", "gb").mapInArrow(run, "a long, b long")


def split_groups(members: DataFrame, labels: DataFrame | None, turn: int) -> DataFrame:
    """``key, rep, c, pivot, pc``: the members of groups of more than one component, with the group's pivot of this turn."""
    rows = members.withColumn("c", F.col("rep")) if labels is None else members.join(labels.withColumnRenamed("node", "rep"), "rep", "left").withColumn("c", F.coalesce("label", "rep")).drop("label")
    pick = F.struct(F.xxhash64(F.lit(turn), "c").alias("o"), F.xxhash64(F.lit(turn), "rep").alias("p"), F.col("rep").alias("rep"), F.col("c").alias("c"))
    groups = rows.groupBy("key").agg(F.min("c").alias("low"), F.max("c").alias("high"), F.min(pick).alias("pick")).filter("low < high")
    return rows.join(groups.select("key", F.col("pick.rep").alias("pivot"), F.col("pick.c").alias("pc")), "key")


def in_blocks(rows: DataFrame, block: int) -> DataFrame:
    """``key, i, j, at, rep, c``: groups dealt as pairs of blocks of about ``block`` members, each member to the pairs that hold its block."""
    sizes = rows.groupBy("key").agg(F.ceil(F.count("*") / F.lit(block)).cast("int").alias("cut"))
    rows = rows.join(sizes, "key").withColumn("at", F.pmod(F.xxhash64("rep"), F.col("cut")).cast("int"))
    spread = rows.select("key", "rep", "c", "at", F.explode(F.sequence(F.lit(0), F.col("cut") - 1)).alias("other"))
    return spread.select("key", F.least("at", "other").alias("i"), F.greatest("at", "other").alias("j"), "at", "rep", "c")


def whole_runs(batches, names):
    """Tables that hold whole runs of equal ``names``, with the runs' bounds; the rows come sorted by them."""
    held = None
    for batch in _then_none(batches):
        parts = ([held] if held is not None else []) + ([pa.Table.from_batches([batch])] if batch is not None and batch.num_rows else [])
        if not parts:
            continue
        table = pa.concat_tables(parts).combine_chunks()
        cols = [table.column(c).to_numpy() for c in names]
        turn = np.flatnonzero(np.logical_or.reduce([c[1:] != c[:-1] for c in cols])) + 1
        if batch is None:
            yield table, np.concatenate(([0], turn, [table.num_rows]))
        elif len(turn):
            held = table.slice(turn[-1])
            yield table.slice(0, turn[-1]), np.concatenate(([0], turn))
        else:
            held = table


def _then_none(batches):
    yield from batches
    yield None


class Members:
    """Columns of a table of group members, and the pairs of a run that are to be looked at."""

    def __init__(self, table: pa.Table, percent: int):
        self.key, self.i, self.j, self.at, self.rep, self.c, self.n = (table.column(k).to_numpy() for k in ("key", "i", "j", "at", "rep", "c", "n"))
        self.c, self.percent = self.c.copy(), percent
        self.regs = np.frombuffer(b"".join(table.column("regs").to_pylist()), np.uint16).reshape(-1, BUCKETS)
        bands = band_keys(np.stack([filled(r) for r in self.regs]))
        own = bands == self.key[:, None]
        self.bands, self.band = bands, np.where(own.any(axis=1), own.argmax(axis=1), -1)  # -1: a group of several bands

    def good(self, a, b):
        """Of pairs of rows: in different components, sizes fit, this is the first band that they share, the estimate passes."""
        ok = (self.c[a] != self.c[b]) & (np.minimum(self.n[a], self.n[b]) * 100 >= np.maximum(self.n[a], self.n[b]) * self.percent)
        ok &= (self.band[a] < 0) | ((self.bands[a] == self.bands[b]).argmax(axis=1) == self.band[a])
        pick = np.flatnonzero(ok)
        ok[pick] = pass_mark(self.regs[a[pick]], self.regs[b[pick]], self.n[a[pick]], self.n[b[pick]], self.percent)
        return ok

    def partners(self, k: int, lo: int, hi: int):
        rest = np.arange(k + 1, hi)
        if self.i[k] != self.j[k]:  # two blocks: pairs within one are looked at elsewhere
            rest = rest[self.at[rest] != self.at[k]]
        return rest[self.good(np.full(len(rest), k), rest)] if len(rest) else rest


def candidates_left(rows: DataFrame, reps: DataFrame, percent: int, block: int) -> DataFrame:
    """``key, rep, c`` of the members with a likely partner in another component of their group."""
    parts = _parts(rows)
    spread = in_blocks(rows, block).join(reps.select("rep", "n", "regs"), "rep").repartition(parts, "key", "i", "j").sortWithinPartitions("key", "i", "j", "rep")

    def run(batches):
        for table, bounds in whole_runs(batches, ("key", "i", "j")):
            m = Members(table, percent)
            hit = np.zeros(table.num_rows, bool)
            twos = bounds[:-1][np.diff(bounds) == 2]
            good = twos[m.good(twos, twos + 1)] if len(twos) else twos
            hit[good] = hit[good + 1] = True
            for lo, hi in zip(bounds[:-1], bounds[1:], strict=True):
                for k in range(lo, hi) if hi - lo > 2 else ():
                    with_k = m.partners(k, lo, hi)
                    if len(with_k):
                        hit[k] = hit[with_k] = True
            yield pa.RecordBatch.from_arrays([pa.array(m.key[hit]), pa.array(m.rep[hit]), pa.array(m.c[hit])], ["key", "rep", "c"])

    names = ["key", "i", "j", "at", "rep", "c", "n", "regs"]
    return spread.select(*names).mapInArrow(run, "key long, rep long, c long").distinct()


def block_links(rows: DataFrame, reps: DataFrame, sets: DataFrame, percent: int, block: int) -> DataFrame:
    """Links that join all components of the groups which have a link at all: likely partners are tested on full sets inside
    the block, and a member is no longer tested against what it has been joined with, so at most one link a member comes out."""
    parts = _parts(rows)
    spread = in_blocks(rows, block).join(reps.select("rep", "n", "regs"), "rep").join(sets.toDF("rep", "grams"), "rep")
    spread = spread.repartition(parts, "key", "i", "j").sortWithinPartitions("key", "i", "j", "rep")

    def run(batches):
        small = (piece for b in batches for piece in sliced([b], 1024))
        for table, bounds in whole_runs(small, ("key", "i", "j")):
            m = Members(table, percent)
            grams = [np.frombuffer(g, U) for g in table.column("grams").to_pylist()]
            a, b = [], []
            for lo, hi in zip(bounds[:-1], bounds[1:], strict=True):
                for k in range(lo, hi):
                    rest = m.partners(k, lo, hi)
                    if not len(rest):
                        continue
                    x, y = grams[k], np.concatenate([grams[r] for r in rest])
                    found = x[np.minimum(np.searchsorted(x, y), len(x) - 1)] == y
                    size = np.array([len(grams[r]) for r in rest])
                    both = np.add.reduceat(found, np.cumsum(size) - size)
                    for r in rest[100 * both >= percent * (len(x) + size - both)]:
                        if m.c[r] != m.c[k]:
                            a.append(m.rep[k])
                            b.append(m.rep[r])
                            part = m.c[lo:hi]
                            part[part == m.c[r]] = m.c[k]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b), pa.int64()), pa.array(np.maximum(a, b), pa.int64())], ["a", "b"]) if a else pa.RecordBatch.from_pydict({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64())})

    names = ["key", "i", "j", "at", "rep", "c", "n", "regs", "grams"]
    return spread.select(*names).mapInArrow(run, "a long, b long")


def finer(large: DataFrame, reps: DataFrame) -> DataFrame:
    """``key, rep, used``: groups that share one band more than those of ``large``, each of its members with all its other bands."""
    own = keyed(reps.join(large.select("rep").distinct(), "rep", "left_semi")).withColumnRenamed("key", "band")
    rows = large.select("rep", "used").join(own, "rep").filter(~F.array_contains("used", F.col("band")))
    rows = rows.select("rep", F.array_sort(F.array_append("used", F.col("band"))).alias("used")).distinct()
    rows = rows.withColumn("key", F.xxhash64("used"))
    return rows.join(rows.groupBy("key").agg(F.count("*").alias("m")).filter("m > 1").select("key"), "key").select("key", "rep", "used")


def in_places(left: DataFrame, percent: int, block: int) -> DataFrame:
    """``key, rep, c`` of the prefix rows (key, rep, c, n, pos) that have a partner of another component which sizes and places allow: if the shared shingle is the first that two sets
    share, they share no more than what follows it in either."""
    parts = _parts(left)
    spread = in_blocks(left, block).join(left.select("key", "rep", "n", "pos"), ["key", "rep"]).repartition(parts, "key", "i", "j")
    a, b = (spread.select("key", "i", "j", *(F.col(c).alias(f"{c}_{side}") for c in ("at", "rep", "c", "n", "pos"))) for side in "ab")
    fits = "rep_a < rep_b and c_a <> c_b and (i = j or at_a <> at_b)"
    size = f"least(n_a, n_b) * 100 >= greatest(n_a, n_b) * {percent}"
    places = f"least(n_a - pos_a, n_b - pos_b) * {100 + percent} >= (n_a + n_b) * {percent}"
    found = a.join(b, ["key", "i", "j"]).filter(f"{fits} and {size} and {places}")
    found = found.groupBy("rep_a", "rep_b", "c_a", "c_b").agg(F.min_by("key", "pos_a").alias("key"))  # each pair at the first shingle that it shares
    return found.select("key", F.explode(F.array(*(F.struct(F.col(f"rep_{x}").alias("rep"), F.col(f"c_{x}").alias("c")) for x in "ab"))).alias("one")).select("key", "one.*").distinct()


def prefix_links(docs: DataFrame, reps: DataFrame, labels: DataFrame | None, turn: int, shingle: int, percent: int, id_col: str, text_col: str, block: int) -> DataFrame | None:
    """The components after the links that no band shows: every pair at the limit shares a shingle of both prefixes."""
    rows = reps.select("rep", F.posexplode("first").alias("pos", "key"))
    crowded = rows.groupBy("key").agg(F.count("*").alias("m")).filter("m > 1").select("key")
    members = stored(rows.join(crowded, "key"), "near-prefixes")
    left = split_groups(members, labels, turn).select("key", "rep", "c", "pos")
    left = stored(left.join(reps.select("rep", "n"), "rep"), "near-left")
    discard(members)
    near = stored(in_places(left, percent, block), "near-places")
    found = stored(candidates_left(near, reps, percent, block), "near-likely")
    sets = stored(shingle_sets(docs, found.select(F.col("rep").alias("id")).distinct(), shingle, id_col, text_col), "near-sets")
    labels = _joined(block_links(found, reps, sets, percent, block), labels)
    discard(left, near, found, sets)
    return labels


def _again(new: DataFrame, old: DataFrame) -> DataFrame:
    """``new`` as a table, in place of the table ``old`` that it is made of."""
    made = stored(new, "near-members")
    discard(old)
    return made


def _joined(links: DataFrame, labels: DataFrame | None) -> DataFrame | None:
    """The components after more links."""
    links = stored(links, "near-links")
    if links.isEmpty():
        discard(links)
        return labels
    edges = links if labels is None else links.unionByName(labels.select(F.col("node").alias("a"), F.col("label").alias("b")))
    new = components(edges)
    discard(links, *([labels] if labels is not None else []))
    return new


def _parts(df: DataFrame) -> int:
    return shuffle_partitions(df.sparkSession)


def near_groups(docs: DataFrame, shingle: int = 3, percent: int = 85, id_col: str = "doc_id", text_col: str = "text", rounds: int = ROUNDS, block: int = BLOCK) -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` for every row of ``docs``."""
    with arrow_rows(docs.sparkSession, ARROW_ROWS):  # all Python stages run inside, as stored tables
        return _near_groups(docs, shingle, percent, id_col, text_col, rounds, block)


def _near_groups(docs: DataFrame, shingle: int, percent: int, id_col: str, text_col: str, rounds: int, block: int) -> DataFrame:
    rows = stored(sketches(docs, shingle, percent, id_col, text_col), "near-sketches")
    classes = rows.filter("n > 0 and id is not null").groupBy("n", "f").agg(F.min("id").alias("rep"), F.count("*").alias("size"), F.first("regs").alias("regs"), F.first("first").alias("first"))
    reps = stored(classes, "near-classes")
    bands = stored(keyed(reps), "near-bands")
    crowded = bands.groupBy("key").agg(F.count("*").alias("m")).filter("m > 1").select("key")
    members = stored(bands.join(crowded, "key"), "near-members")
    discard(bands)
    involved = stored(members.select(F.col("rep").alias("id")).distinct(), "near-ids")
    sets = stored(shingle_sets(docs, involved, shingle, id_col, text_col), "near-sets")
    members = _again(members.withColumn("used", F.array("key")), members)
    labels, turn = None, 0
    for level in range(LEVELS):
        for _ in range(rounds):
            left = stored(split_groups(members, labels, turn), "near-left")
            turn += 1
            if left.isEmpty():
                discard(left)
                break
            pairs = left.filter("c <> pc").select(F.least("rep", "pivot").alias("a"), F.greatest("rep", "pivot").alias("b")).distinct()
            members = _again(left.select("key", "rep", "used"), members)
            labels = _joined(confirmed(likely(pairs, reps, percent), sets, percent), labels)
            discard(left)
        left = stored(split_groups(members, labels, turn).select("key", "rep", "c", "used"), "near-left")
        turn += 1
        sizes = left.groupBy("key").agg(F.count("*").alias("m"))
        if left.isEmpty():
            discard(left)
            break
        large = stored(sizes.filter(F.col("m") > (block if level + 1 < LEVELS else 1 << 62)).select("key"), "near-large")
        done = large.isEmpty()
        small = left if done else left.join(large, "key", "left_anti")
        likely_left = stored(candidates_left(small.select("key", "rep", "c"), reps, percent, block), "near-likely")
        labels = _joined(block_links(likely_left, reps, sets, percent, block), labels)
        if not done:
            members = _again(finer(left.join(large, "key", "left_semi"), reps), members)
        discard(left, large, likely_left)
        if done:
            break
    discard(members, involved, sets)
    tidy_driver(docs.sparkSession)
    labels = prefix_links(docs, reps, labels, turn, shingle, percent, id_col, text_col, block)
    copies = reps.filter("size > 1").select("n", "f", "rep")
    out = rows.drop("regs", "first").join(copies, ["n", "f"], "left").withColumn("rep", F.coalesce("rep", "id"))
    if labels is not None:
        out = out.join(labels.withColumnRenamed("node", "rep"), "rep", "left").withColumn("rep", F.coalesce("label", "rep"))
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.col("rep").alias("component_id"), F.col("id").eqNullSafe(F.col("rep")).alias("kept"))


def drop_near_copies(docs: DataFrame, shingle: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one document of each group; all columns stay.  Rows are told apart even where they share an id."""
    return by_row(docs, id_col, lambda rows, key: without(rows, near_groups(rows, shingle, percent, key, text_col).filter(~F.col("kept")).select(key), key))


def op5_near_dedup(spark, sf_dir):
    return near_groups(documents(spark, sf_dir))
