"""Removal of repeated byte strings with suffix arrays.

A byte goes if some string of ``LENGTH`` bytes that covers it starts anywhere else too, in the same text or another.  A suffix array of 100 TB is
out of reach, and most suffixes need none: the work is dealt so that equal strings meet, and only what is still open is sorted.

1. Winnowing: a window (string of ``LENGTH`` bytes) is given to its smallest hashed ``GRAM``-byte gram, the leftmost of equals.  Equal windows have equal grams at
   equal offsets, so they always get the same anchor hash; neighbouring windows mostly share one anchor and form a segment.
   One row a segment: anchor hash, segment hash, text, place.
2. Anchors that occur once have no repeat.  Segments equal as a whole are repeated as a whole.  Only anchors with differing segments are open: one copy of each
   of those segments is cut from the texts and brought to its anchor's shard.
3. A shard is a run of whole anchors.  In it, windows are narrowed by the bytes common to ``STEP`` neighbouring offsets; contexts that share these with another
   are laid end to end, the common bytes written as three symbols, their suffix array is made by induced sorting, and permuted common prefixes as long as a window
   mark repeats.
4. Anchors with more than ``GROUP`` differing segments (a passage that starts or ends in very many texts) are not gathered: their windows are narrowed by
   counts of hashes with map-side combine (``marks_by_narrowing``), so no task holds the group.
5. Marked ranges go back to the segments' places, are merged for each text, and the texts are cut.

Segments, contexts and the windows of step 4 are compared by 64-bit hashes beside the anchor's own 64 bits.  A text is known by its id and a
hash of itself, so rows that repeat an id are kept apart.

Edge cases: null texts are empty; texts below ``LENGTH`` bytes are never cut; exact copies of a long text are all emptied; repeated rows count as
copies of each other; overlapping repeats of one text (runs of one character) count; cuts may fall inside a character, so kept text is binary;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, documents, shuffle_partitions, sliced, stored
from .hashing import BASE, U, mix, powers, text_buffer
from .suffix_array import common_prefixes, induced_sort

LENGTH, GRAM, STEP, GROUP, SHARD_BYTES, SMALL = 200, 32, 24, 512, 4_000_000, 250_000
WIDTHS = (24, 3, 1)
NO_ID = -(1 << 63)


def prefix_values(data: np.ndarray) -> np.ndarray:
    total = np.zeros(len(data) + 1, U)
    np.cumsum((data.astype(U) + U(1)) * powers(len(data) + 1)[0][: len(data)], out=total[1:])
    return total


def span_hash(total: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of the bytes from start to end, wherever they stand."""
    return mix((total[end] - total[start]) * powers(len(total))[1][start])


def segments(data: np.ndarray, offsets: np.ndarray, length: int, gram: int):
    """(row, first, last, anchor, hash, segment hash) of each segment: windows first..last (by start) of a row share the anchor at ``anchor``."""
    empty = [np.zeros(0, np.int64)] * 4 + [np.zeros(0, U)] * 2
    n, wide = len(data), length - gram + 1
    q = n - length + 1
    if q <= 0:
        return empty
    total = prefix_values(data)
    m = n - gram + 1
    at = np.arange(m)
    value = span_hash(total, at, at + gram)
    low = U(n.bit_length())
    ranked = np.full(-(-m // wide) * wide, np.iinfo(U).max, U)
    ranked[:m] = ((value >> low) << low) | at.astype(U)  # by hash, then leftmost
    block = ranked.reshape(-1, wide)
    ahead = np.minimum.accumulate(block, axis=1).ravel()
    behind = np.minimum.accumulate(block[:, ::-1], axis=1)[:, ::-1].ravel()
    anchor = (np.minimum(behind[:q], ahead[wide - 1 : wide - 1 + q]) & ((U(1) << low) - U(1))).astype(np.int64)
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    anchor[row[:q] != row[length - 1 : length - 1 + q]] = -1
    turn = np.flatnonzero(np.diff(anchor)) + 1
    first, last = np.concatenate(([0], turn)), np.concatenate((turn, [q])) - 1
    keep = anchor[first] >= 0
    first, last = first[keep], last[keep]
    a = anchor[first]
    seg = mix(span_hash(total, first, last + length) + (a - first).astype(U) * BASE + (last - first).astype(U))
    return row[first], first, last, a, value[a], seg


def keyed_texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("id"), F.hash(text).alias("th"), text.alias("text"))


def find_segments(texts: DataFrame, length: int, gram: int) -> DataFrame:
    """``h, seg, id, th, at, off, len``: a row for each segment; ``at``: first window, ``off``: anchor less that, ``len``: windows."""

    def run(batches):
        for b in sliced(batches):
            data, offsets = text_buffer(b.column(2))
            row, first, last, a, h, seg = segments(data, offsets, length, gram)
            cols = [pa.array(h.view(np.int64)), pa.array(seg.view(np.int64)), b.column(0).take(pa.array(row)), b.column(1).take(pa.array(row)), *(pa.array(x.astype(np.int32)) for x in (first - offsets[row], a - first, last - first + 1))]
            yield pa.RecordBatch.from_arrays(cols, ["h", "seg", "id", "th", "at", "off", "len"])

    return texts.mapInArrow(run, "h long, seg long, id long, th int, at int, off int, len int")


DIGIT = 248  # three digits beside the bytes stay under 1024 symbols


def same_cores(data, first, group, wide):
    """Three digits for each core (the ``wide`` bytes from ``first``): equal where the bytes are, which decide beyond the hashes that made the groups."""
    number, lead, group = np.unique(group, return_index=True, return_inverse=True)
    unlike = []
    for a in range(0, len(first), 8192):
        rows = data[first[a : a + 8192, None] + np.arange(wide)]
        like = data[first[lead[group[a : a + 8192]]][:, None] + np.arange(wide)]
        unlike.append(a + np.flatnonzero((rows != like).any(axis=1)))
    unlike = np.concatenate(unlike)
    if len(unlike):  # one hash for different bytes
        rows = np.column_stack((group[unlike], data[first[unlike, None] + np.arange(wide)]))
        group[unlike] = len(number) + np.unique(rows, axis=0, return_inverse=True)[1].ravel()
    return group // DIGIT**2, group // DIGIT % DIGIT, group % DIGIT


def shard_marks(h, seg, off, size, data, bounds, length, step):
    """(segment, first, last) of repeated windows among the segments of whole anchors, by suffix array.

    ``data[bounds[k]:bounds[k + 1]]``: the bytes of segment k, of ``size[k]`` windows with the anchor at ``off[k]``."""
    total = prefix_values(data)
    part = np.arange(-(-int(off.max(initial=0) + 1) // step))
    k, j = (x.ravel() for x in np.meshgrid(np.arange(len(h)), part, indexing="ij"))
    # offsets of the anchor in a window, near to far; window start = off - offset
    near = np.maximum(j * step, off[k] - size[k] + 1)
    far = np.minimum(j * step + step - 1, off[k])
    live = near <= far
    k, j, near, far = k[live], j[live], near[live], far[live]
    anchor = bounds[k] + off[k]
    core = span_hash(total, anchor - j * step, anchor - (j * step + step - 1) + length)
    begin, end = anchor - far, anchor - near + length
    whole = mix(span_hash(total, begin, end) + (near.astype(U) * BASE + far.astype(U)))
    key = mix(h[k].view(U) * BASE + mix(core + j.astype(U)))
    _, group, many = np.unique(key, return_inverse=True, return_counts=True)
    _, kind, one, copies = np.unique(mix(key + whole), return_index=True, return_inverse=True, return_counts=True)
    marked = copies[one] > 1  # equal contexts: repeated as a whole
    kinds = np.bincount(group[kind], minlength=len(many))
    use = kind[kinds[group[kind]] > 1]  # one of each context that shares its core with a different one
    found_k, found_a, found_b = [k[marked]], [(off[k] - far)[marked]], [(off[k] - near)[marked]]
    if len(use):
        # the bytes of a core stand for themselves by three digits of their group's number: a window is step - 1 bytes around them
        wide = length - step + 1
        first = (anchor - j * step)[use]
        digits = same_cores(data, first, group[use], wide)
        begin, end, size_of = begin[use], end[use], (end - begin)[use] - wide + len(digits)
        window = step - 1 + len(digits)
        start = np.cumsum(size_of + 1) - size_of - 1
        t = np.ones(int(start[-1] + size_of[-1] + 2), np.int32)  # 1 parts contexts, 0 closes
        t[-1] = 0
        for from_, to, at in ((begin, first, start), (first + wide, end, start + first - begin + len(digits))):
            n = to - from_
            inner = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
            t[np.repeat(at, n) + inner] = data[np.repeat(from_, n) + inner].astype(np.int32) + 2
        for d, digit in enumerate(digits):
            t[start + first - begin + d] = 258 + DIGIT * d + digit
        sa = induced_sort(t)
        common = common_prefixes(t, sa, window)
        hit = common >= window  # as the suffix before it; so is that one
        same = np.zeros(len(t), bool)
        same[hit] = True
        at = np.flatnonzero(hit[sa])
        same[sa[at - 1]] = True
        pos = np.flatnonzero(same)
        ctx = np.searchsorted(start, pos, "right") - 1
        rel = pos - start[ctx]
        ok = rel + window <= size_of[ctx]
        ctx, rel = ctx[ok], rel[ok]
        # ranges of neighbouring windows; contexts with copies are marked as a whole already, for all their holders
        cut = np.flatnonzero((np.diff(ctx) != 0) | (np.diff(rel) != 1)) + 1
        lo, hi = np.concatenate(([0], cut)).astype(np.int64), np.concatenate((cut, [len(ctx)])).astype(np.int64) - 1
        if len(ctx):
            src = use[ctx[lo]]
            single = copies[one[src]] == 1
            src, ra, rb = src[single], rel[lo][single], rel[hi][single]
            found_k.append(k[src])
            found_a.append((off[k] - far)[src] + ra)
            found_b.append((off[k] - far)[src] + rb)
    return np.concatenate(found_k), np.concatenate(found_a), np.concatenate(found_b)


def marks_in_shards(open_segments: DataFrame, length: int, step: int) -> DataFrame:
    """``h, seg, a, b``: repeated windows a..b of the segments of anchors that a shard can hold."""
    parts = 4 * shuffle_partitions(open_segments.sparkSession)
    sorted_in = open_segments.select("h", "seg", "off", "len", "bytes").repartition(parts, "h").sortWithinPartitions("h")

    def run(batches):
        held: list = []
        size = 0

        def work(table: pa.Table):
            h, seg = (table.column(c).to_numpy().astype(np.int64) for c in ("h", "seg"))
            off, n = (table.column(c).to_numpy().astype(np.int64) for c in ("off", "len"))
            data, bounds = text_buffer(table.column("bytes").combine_chunks())
            k, a, b = shard_marks(h, seg, off, n, data, bounds, length, step)
            return pa.RecordBatch.from_arrays([pa.array(h[k]), pa.array(seg[k]), pa.array(a.astype(np.int32)), pa.array(b.astype(np.int32))], ["h", "seg", "a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            size += batch.nbytes
            if size >= SHARD_BYTES:
                table = pa.Table.from_batches(held)
                hs = table.column("h").to_numpy()
                cut = int(np.searchsorted(hs, hs[-1], "left"))  # the last anchor may go on
                if cut:
                    yield work(table.slice(0, cut))
                rest = table.slice(cut).combine_chunks()
                held, size = rest.to_batches(), rest.nbytes
        if held:
            yield work(pa.Table.from_batches(held))

    return sorted_in.mapInArrow(run, "h long, seg long, a int, b int")


def marks_by_narrowing(open_segments: DataFrame, length: int, widths=WIDTHS) -> DataFrame:
    """The same for anchors with very many segments, without gathering them.

    The windows of a segment are cut into ranges of ``width`` neighbouring offsets, each with the bytes that its windows share (core) and all their bytes
    (context).  A core held once is no repeat; a context held twice is one as a whole; other ranges are cut again with the next width.
    At width 1 core and context are the window.  Every step is a count by hash with map-side combine."""
    segments_here = stored(open_segments.select("h", "seg", "off", "len", "bytes"), "repeat-hot")
    left = segments_here.select("h", "seg", (F.col("off") - F.col("len") + 1).alias("near"), F.col("off").alias("far"))
    marks = []
    for width in widths:

        def run(batches, width=width):
            for b in sliced(batches, 512):
                if not b.num_rows:
                    continue
                data, bounds = text_buffer(b.column(3))
                off, near, far = (b.column(k).to_numpy().astype(np.int64) for k in (2, 4, 5))
                n = far // width - near // width + 1
                row = np.repeat(np.arange(b.num_rows), n)
                j = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + (near // width)[row]
                near, far = np.maximum(near[row], j * width), np.minimum(far[row], j * width + width - 1)
                total, anchor = prefix_values(data), bounds[row] + off[row]
                core = mix(span_hash(total, anchor - j * width, anchor - (j * width + width - 1) + length) + j.astype(U) * BASE)
                context = mix(span_hash(total, anchor - far, anchor - near + length) + near.astype(U) * BASE + far.astype(U))
                cols = [b.column(0).take(pa.array(row)), b.column(1).take(pa.array(row)), *(pa.array(x.astype(np.int32)) for x in (off[row] - far, off[row] - near, near, far)), *(pa.array(x.view(np.int64)) for x in (core, context))]
                yield pa.RecordBatch.from_arrays(cols, ["h", "seg", "a", "b", "near", "far", "core", "context"])

        cut = segments_here.join(left, ["h", "seg"]).select("h", "seg", "off", "bytes", "near", "far")
        cut = stored(cut.mapInArrow(run, "h long, seg long, a int, b int, near int, far int, core long, context long"), "repeat-ranges")
        held = stored(cut.groupBy("h", "core", "context").agg(F.count("*").alias("c"), F.min(F.struct("seg", "near", "far")).alias("one")), "repeat-contexts")
        marks.append(cut.join(held.filter("c > 1").select("h", "core", "context"), ["h", "core", "context"], "left_semi").select("h", "seg", "a", "b"))
        if width > 1:  # one holder of each context goes on, where its core has others
            shared = stored(held.groupBy("h", "core").agg(F.count("*").alias("k")).filter("k > 1").select("h", "core"), "repeat-cores")
            left = stored(held.join(shared, ["h", "core"], "left_semi").select("h", "one.*"), "repeat-left")
    return reduce(DataFrame.unionByName, marks)


def repeated_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int = GRAM, step: int = STEP, group: int = GROUP) -> DataFrame:
    """``id, th, spans``: for each text with repeats, its repeated byte ranges (start, end), ascending and apart.  A table in the shared folder."""
    texts = keyed_texts(docs, id_col, text_col)
    found = stored(find_segments(texts, length, gram), "repeat-segments")
    anchors = stored(found.groupBy("h").agg(F.count("*").alias("c")).filter("c > 1").select("h"), "repeat-anchors")
    places = stored(found.join(anchors, "h", "left_semi"), "repeat-places")
    discard(found, anchors)
    kinds = places.groupBy("h", "seg").agg(F.count("*").alias("c"), F.min(F.struct("id", "th", "at")).alias("one"), F.first("off").alias("off"), F.first("len").alias("len"))
    kinds = stored(kinds, "repeat-kinds-alone")
    per = stored(kinds.groupBy("h").agg(F.count("*").alias("d")), "repeat-per-anchor")
    kinds = stored(kinds.join(per, "h"), "repeat-kinds")
    whole = kinds.filter("c > 1").select("h", "seg", F.lit(0).alias("a"), (F.col("len") - 1).cast("int").alias("b"))

    wanted = kinds.filter("d > 1").select("one.id", "one.th", F.struct("h", "seg", F.col("one.at").alias("at"), "off", "len", "c", "d").alias("s"))
    wanted = stored(wanted.groupBy("id", "th").agg(F.collect_list("s").alias("s")), "repeat-wanted")  # as many as the text has segments
    cut_from = only(texts, wanted).join(wanted, ["id", "th"])

    def cut(batches):
        for b in sliced(batches, 64):
            rows: dict[str, list] = {c: [] for c in ("h", "seg", "off", "len", "c", "d", "bytes")}
            for text, want in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                raw = text.encode()
                for s in want:
                    for c in ("h", "seg", "off", "len", "c", "d"):
                        rows[c].append(s[c])
                    rows["bytes"].append(raw[s["at"] : s["at"] + s["len"] - 1 + length])
            yield pa.RecordBatch.from_arrays([pa.array(rows["h"], pa.int64()), pa.array(rows["seg"], pa.int64()), pa.array(rows["off"], pa.int32()), pa.array(rows["len"], pa.int32()), pa.array(rows["c"], pa.int64()), pa.array(rows["d"], pa.int64()), pa.array(rows["bytes"], pa.binary())], list(rows))

    opened = cut_from.select("text", "s").mapInArrow(cut, "h long, seg long, off int, len int, c long, d long, bytes binary")
    # a text held by repeated rows of one id comes once for each
    opened = stored(opened.dropDuplicates(["h", "seg"]), "repeat-open")
    marks = whole.unionByName(marks_in_shards(opened.filter(F.col("d") <= group), length, step)).unionByName(marks_by_narrowing(opened.filter(F.col("d") > group), length))
    hits = places.join(marks, ["h", "seg"]).select("id", "th", F.struct((F.col("at") + F.col("a")).alias("f"), (F.col("at") + F.col("b") + length).alias("t")).alias("r"))
    spans = stored(hits.groupBy("id", "th").agg(F.sort_array(F.collect_set("r")).alias("r")), "repeat-spans")  # as many as the text has windows at most
    discard(places, kinds, wanted, opened)
    return spans


def only(texts: DataFrame, wanted: DataFrame) -> DataFrame:
    """``texts`` that ``wanted`` names, before any text is shuffled where the names are few enough to send out."""
    names = wanted.select("id", "th")
    return texts.join(F.broadcast(names), ["id", "th"], "left_semi") if wanted.count() <= SMALL else texts


def remove_repeats(docs: DataFrame, finish, schema: str, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """One row a text: the id and what ``finish(raw bytes, [(start, end), ...])`` makes of it, for the columns of ``schema``."""
    from pyspark.sql.pandas.types import to_arrow_type

    spans = repeated_spans(docs, id_col, text_col, **how)
    out_type = docs.sparkSession.createDataFrame([], schema).schema

    def run(batches):
        for b in sliced(batches):
            made = []
            for text, r in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                apart: list[list[int]] = []
                for x in r or ():
                    if apart and x["f"] <= apart[-1][1]:
                        apart[-1][1] = max(apart[-1][1], x["t"])
                    else:
                        apart.append([x["f"], x["t"]])
                made.append(finish(text.encode(), apart))
            yield pa.RecordBatch.from_arrays([pa.array([None if i == NO_ID else i for i in b.column(0).to_pylist()], pa.int64()), *(pa.array([m[k] for m in made], to_arrow_type(f.dataType)) for k, f in enumerate(out_type))], ["id", *out_type.names])

    texts = keyed_texts(docs, id_col, text_col)
    if spans.count() <= SMALL:
        names = F.broadcast(spans.select("id", "th"))
        none = F.lit(None).cast(spans.schema["r"].dataType)
        rows = texts.join(names, ["id", "th"], "left_semi").join(spans, ["id", "th"]).select("id", "text", "r").unionByName(texts.join(names, ["id", "th"], "left_anti").select("id", "text", none.alias("r")))
    else:
        rows = texts.join(spans, ["id", "th"], "left").select("id", "text", "r")
    columns = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in out_type)
    return rows.mapInArrow(run, f"id long, {columns}").withColumnRenamed("id", id_col)


def kept_bytes(raw: bytes, spans) -> bytes:
    out, last = [], 0
    for f, t in spans:
        out.append(raw[last:f])
        last = t
    return b"".join([*out, raw[last:]])


def digest(raw: bytes, spans):
    kept = kept_bytes(raw, spans)
    return len(raw), len(raw) - len(kept), len(spans), hashlib.sha256(kept).hexdigest()


def kept_texts(docs: DataFrame, **how) -> DataFrame:
    """``id, kept binary``: the bytes that stay."""
    return remove_repeats(docs, lambda raw, spans: (kept_bytes(raw, spans),), "kept binary", **how)


def op10_suffix_dedup(spark, sf_dir):
    return remove_repeats(documents(spark, sf_dir), digest, "n_bytes long, n_removed long, n_spans long, kept_sha256 string")
