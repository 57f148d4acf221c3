"""Byte-level BPE encoding and decoding with Spark higher-order functions.

The merging itself is one column expression, ``merged_ids``: a word is the array of its bytes, and a fold merges the adjacent pair of
lowest rank (the leftmost of equals) until none has a rank.  The ranks are a literal map inside the expression, from pairs of ids to the id they
make: a sparse matrix whose rows are shifted into one array (``rank_rows``), so a look-up is two array reads whatever the vocabulary's size.

A distinct word is worth folding once, but words are too many to join each occurrence in a text with them (that would shuffle several
times the corpus).  So:

1. an Arrow stage splits each text once and writes it as places in the dictionary of its *block* (a run of texts of one task: ``BLOCK_WORDS`` distinct words
   or ``BLOCK_BYTES`` characters close it, so a worker holds that much and one text at most); a block is one row;
2. the words of all blocks are counted (each comes once for a block, so no word is hot); those of most blocks, ``DICTIONARY_WORDS`` at most, are folded once
   and sent to the workers.  This is a cache of bounded size only: results do not depend on it;
3. a second Arrow stage looks the block's words up there, the others are folded in place, once for each block that has them;
4. a third puts the words' ids in the places of the block's texts.  Nothing but the counts is shuffled;
5. decoding concatenates the pieces of the ids, as an expression (``decoded_bytes``).

Pieces of more than ``FOLD_BYTES`` bytes (unbroken strings) are merged in stage 1 by ``heap_merge``, which gives the same ids in n log n steps; a fold takes
the square of a piece's length.  Pieces that are in the vocabulary as a whole need no fold.

Edge cases: null and empty texts have no ids; repeated rows are encoded as rows of their own; special-token strings in a text are ordinary text;
other columns are ignored; an empty table gives an empty result; a very long text is a block of its own.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import json
from collections import defaultdict
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, discard, documents, short_plans, shuffle_partitions, sliced, stored, tidy, tidy_driver

BLOCK_WORDS, BLOCK_BYTES, FOLD_BYTES, GROUP = 400_000, 64_000_000, 1024, 64
DICTIONARY_WORDS, DICTIONARY_BYTES = 800_000, 32
SPLIT_ROWS = 256  # texts of an Arrow batch: it is held in the executor's JVM and in the worker, and a block is made of many


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


def pair_ranks(ranks: dict[bytes, int]) -> dict[tuple[int, int], int]:
    """(left id, right id) to the rank of what they merge to."""
    return {(ranks[t[:k]], ranks[t[k:]]): r for t, r in ranks.items() for k in range(1, len(t)) if t[:k] in ranks and t[k:] in ranks}


ID, AT = 20, 16  # bits of an id, of a place in a word
NO_RANK = 1 << ID  # and above: no such pair
SHORT = 8  # entries of a row
EDGE = NO_RANK - 1  # stands at both ends of a word and pairs with nothing


def rank_rows(pairs: dict[tuple[int, int], int]) -> tuple[list[int], list[int | None]]:
    """(shift of each left id, table): ``table[shift[left] + right]`` is left and rank in one number where the pair has a rank; another row's entry or
    none elsewhere.  Rows with most entries are placed first, at the first shift that fits; short rows at the first of a row of seeded tries."""
    rows: dict[int, list[int]] = defaultdict(list)
    for a, b in pairs:
        rows[a].append(b)
    shift, wide = [0] * (max(rows, default=-1) + 1), max((b for _, b in pairs), default=0) + 1
    order = sorted(rows, key=lambda a: (-len(rows[a]), a))
    free, at, used = np.ones(2 * wide + 512, bool), 0, 1
    for a in order:
        if len(rows[a]) <= SHORT:
            break
        b, at = np.array(rows[a]), max(0, at - 1024)  # what lies further back is full for longer rows
        while True:
            if at + wide + 512 > len(free):
                free = np.concatenate((free, np.ones(wide + 512, bool)))
            s = np.arange(at, at + 512)
            for other in b:
                s = s[free[s + other]]
                if not len(s):
                    break
            if len(s):
                break
            at += 512
        shift[a] = int(s[0])
        free[shift[a] + b] = False
        used = max(used, shift[a] + int(b.max()) + 1)
    # short rows: seeded shifts (they may be negative) in as much room as the pairs take, and a little more after many tries
    taken, room = bytearray(~free[:used]), max(used, len(pairs) * 5 // 4)
    taken.extend(bytes(room - used))
    for a in order:
        if len(rows[a]) <= SHORT:
            low, high = min(rows[a]), max(rows[a])
            tries, s = 0, a * 40503
            while True:
                s, tries = s + 30011, tries + 1
                if tries % 4096 == 0:
                    taken.extend(bytes(len(taken) // 8 + high - low + 1))
                if high - low < len(taken):
                    first = s % (len(taken) - high + low) - low
                    if not any(taken[first + b] for b in rows[a]):
                        break
            shift[a] = first
            for b in rows[a]:
                taken[first + b] = 1
    table: list[int | None] = [None] * len(taken)
    for (a, b), r in pairs.items():
        table[shift[a] + b] = (a << ID) + r
    return shift, table


_made: dict[int, tuple] = {}  # of each vocabulary: itself and its literals, made once


def literal(values: list, of: str):
    return F.from_json(F.lit(json.dumps(values, separators=(",", ":"))), f"array<{of}>")


def rank_literal(ranks: dict[bytes, int]):
    """The literal rank map, the bytes' ids beside it: ``shift``, ``table``, ``bytes``."""
    if id(ranks) not in _made:
        shift, table = rank_rows(pair_ranks(ranks))
        own = [ranks.get(bytes([k])) for k in range(256)]
        _made[id(ranks)] = (ranks, *(json.dumps(x, separators=(",", ":")) for x in (shift, table, own)))
    arrays = zip(("shift", "table", "bytes"), ("int", "bigint", "int"), _made[id(ranks)][1:], strict=True)
    return F.struct(*(F.from_json(F.lit(text), f"array<{of}>").alias(name) for name, of, text in arrays))


def rank_of(maps, a, b):
    """The rank of the pair of ids; NO_RANK where they make nothing (an entry of another row differs above the rank's bits)."""
    found = F.get(maps["table"], F.get(maps["shift"], a.cast("int")) + b.cast("int"))
    return F.least(found.bitwiseXOR(F.shiftleft(a.cast("long"), ID)), long(NO_RANK))


def long(value: int):
    return F.lit(value).cast("long")


def bound(value, use):
    """``use(value)`` with the value computed once."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def byte_array(word):
    """array<int>: the bytes of a string."""
    return F.transform(F.split(F.decode(F.encode(word, "UTF-8"), "ISO-8859-1"), ""), lambda c: F.ascii(c))


def merged_ids(word, maps):
    """array<int>: the ids of a word (string of at least one byte), by a fold that merges one pair a step.

    An entry of the folded array is the rank of the pair that begins there, the place of its first byte and its id in one number: the least entry is the
    pair to merge, the leftmost of equals."""
    id_of = lambda x: x.bitwiseAND(long((1 << ID) - 1))
    entry = lambda rank, rest: F.shiftleft(rank, ID + AT).bitwiseOR(rest)
    edge = F.array(long((NO_RANK << ID + AT) + EDGE))

    def first(ids):
        return F.transform(ids, lambda x, i: entry(rank_of(maps, x, F.get(ids, i + 1)), F.shiftleft(i.cast("long"), ID).bitwiseOR(x.cast("long"))))

    def merge(parts, _):
        def at(least, j):  # j: the pair's place, from 1; its rank is the id of what it makes
            made = F.shiftright(least, ID + AT)
            before = lambda x: entry(rank_of(maps, id_of(x), made), x.bitwiseAND(long((1 << ID + AT) - 1)))
            here = entry(rank_of(maps, made, id_of(F.get(parts, j + 1))), least.bitwiseAND(long(((1 << AT) - 1) << ID)).bitwiseOR(made))
            return F.array_remove(F.transform(parts, lambda x, i: F.when(i == j - 2, before(x)).when(i == j - 1, here).otherwise(x)), F.get(parts, j))

        return bound(F.array_min(parts), lambda m: F.when(m >= long(NO_RANK << ID + AT), parts).otherwise(bound(F.array_position(parts, m).cast("int"), lambda j: at(m, j))))

    def fold(start):
        whole = F.concat(edge, first(start), edge)
        return F.aggregate(F.sequence(F.lit(2), F.greatest(F.size(start), F.lit(2))), whole, merge, lambda p: F.transform(F.slice(p, F.lit(2), F.size(p) - 2), lambda x: id_of(x).cast("int")))

    return bound(F.transform(byte_array(word), lambda b: F.get(maps["bytes"], b)), fold)


def decoded_bytes(ids, ranks: dict[bytes, int]):
    """binary: the pieces of an id array, concatenated."""
    pieces = [""] * (max(ranks.values(), default=-1) + 1)
    for piece, rank in ranks.items():
        pieces[rank] = piece.decode("latin-1")
    return bound(literal(pieces, "string"), lambda table: F.encode(F.array_join(F.transform(ids, lambda i: F.get(table, i)), ""), "ISO-8859-1"))


def heap_merge(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The ids of one long piece: a heap of (rank, place) over a linked list of parts."""
    if piece in ranks:
        return [ranks[piece]]
    n = len(piece)
    end, nxt, prv = list(range(1, n + 1)), list(range(1, n + 1)), list(range(-1, n - 1))
    live = [True] * n

    def pair(i):
        j = nxt[i]
        return ranks.get(piece[i : end[j]]) if j < n else None

    heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        r, i, e = heapq.heappop(heap)
        if not live[i] or nxt[i] >= n or end[nxt[i]] != e:
            continue
        j = nxt[i]
        live[j], end[i], nxt[i] = False, end[j], nxt[j]
        if nxt[i] < n:
            prv[nxt[i]] = i
        for k in (prv[i], i):
            if k >= 0 and (q := pair(k)) is not None:
                heapq.heappush(heap, (q, k, end[nxt[k]]))
    return [ranks[piece[i : end[i]]] for i in range(n) if live[i]]


BLOCK = "ids array<{id}>, sizes array<int>, codes array<binary>, open array<string>, done_at array<int>, done array<array<int>>"
INTS = pa.list_(pa.int32())


def packed(places: np.ndarray) -> bytes:
    """uint32 numbers, byte by byte: the high bytes are mostly equal."""
    return pa.compress(np.ascontiguousarray(places.view(np.uint8).reshape(-1, 4).T).tobytes(), codec="zstd", asbytes=True) if len(places) else b""


def unpacked(raw: bytes, count: int) -> np.ndarray:
    if not count:
        return np.zeros(0, np.uint32)
    planes = np.frombuffer(pa.decompress(raw, 4 * count, codec="zstd"), np.uint8)
    return np.ascontiguousarray(planes.reshape(4, -1).T).view(np.uint32).ravel()


def split_texts(texts: DataFrame, ranks: dict[bytes, int], pattern: str, block_words: int, block_bytes: int) -> DataFrame:
    """A row for each block: its texts' ids and numbers of words, the texts as places in the block's dictionary (``GROUP`` texts packed together), and that
    dictionary: words whose ids are known (``done``) with their places, and in the other places words that are still to be folded (``open``)."""
    shared = texts.sparkSession.sparkContext.broadcast(ranks)

    def run(batches):
        import regex

        known, find = shared.value, regex.compile(pattern).findall
        place: dict[str, int] = defaultdict()
        place.default_factory = place.__len__
        ids, rows, size = [], [], 0

        def block():
            codes = [packed(np.concatenate(rows[k : k + GROUP])) for k in range(0, len(rows), GROUP)]
            todo, done_at, done = [], [], []
            for at, word in enumerate(place):
                raw = word.encode()
                if raw in known:
                    done_at.append(at)
                    done.append([known[raw]])
                elif len(raw) > FOLD_BYTES:
                    done_at.append(at)
                    done.append(heap_merge(raw, known))
                else:
                    todo.append(word)
            made = [pa.concat_arrays(ids), *(pa.array(x, t) for x, t in (([len(r) for r in rows], pa.int32()), (codes, pa.binary()), (todo, pa.string()), (done_at, pa.int32()), (done, INTS)))]
            return pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array([0, len(x)], pa.int32()), x) for x in made], ["ids", "sizes", "codes", "open", "done_at", "done"])

        for batch in sliced(batches, 64):
            first = 0
            for k, text in enumerate(batch.column(1).to_pylist()):
                words = find(text)
                rows.append(np.fromiter(map(place.__getitem__, words), np.uint32, len(words)))
                size += len(text)
                if len(place) >= block_words or size >= block_bytes:
                    ids.append(batch.column(0).slice(first, k + 1 - first))
                    yield block()
                    ids, rows, size, first = [], [], 0, k + 1
                    place.clear()
            ids.append(batch.column(0).slice(first))
        if rows:
            yield block()
        del ids, rows
        place.clear()
        tidy()

    return texts.mapInArrow(run, BLOCK.format(id=texts.schema["id"].dataType.simpleString()))


def frequent_words(coded: DataFrame, maps, dictionary_words: int) -> pa.Table:
    """``word, ids``: words that most blocks have, in two blocks at least.

    A class holds the words of about as many blocks (a sixteenth of a power of two), so the classes are few for any corpus; the best classes that fit are taken, and of
    the next one a part by hash."""
    counts = coded.select(F.explode("open").alias("word")).groupBy("word").count().filter(f"count > 1 and octet_length(word) <= {DICTIONARY_BYTES}")
    counts = stored(counts.select("word", F.floor(F.log2("count") * 16).cast("int").alias("class")), "bpe-words")
    room, whole, share = dictionary_words, None, 0.0
    for c in sorted(counts.groupBy("class").agg(F.count("*").alias("words")).collect(), reverse=True):  # at most 16 * 63 rows
        if c["words"] > room:
            share = room / c["words"]
            break
        room, whole = room - c["words"], c["class"]
    least = F.lit(1 << 20 if whole is None else whole)
    part = F.pmod(F.xxhash64("word"), F.lit(1 << 20)) < F.lit(int(share * (1 << 20)))
    next_class = counts.filter(F.col("class") < least).agg(F.max("class")).first()[0]
    words = counts.filter((F.col("class") >= least) | ((F.col("class") == F.lit(next_class)) & part)).select("word").repartition(2 * shuffle_partitions(coded.sparkSession))
    table = words.select("word", bound(maps, lambda m: merged_ids(F.col("word"), m)).alias("ids")).toArrow()
    discard(counts)
    return table


def flat(lists) -> tuple[np.ndarray, np.ndarray]:
    """(values, sizes) of a list array without nulls."""
    return lists.flatten().to_numpy(zero_copy_only=False), np.diff(lists.offsets.to_numpy()).astype(np.int64)


def whole(frequent: pa.Table) -> bytes:
    """``frequent`` as one run of rows with the types that workers need, so that they read it where it lies and copy nothing."""
    table = frequent.cast(pa.schema([("word", pa.string()), ("ids", INTS)])).combine_chunks()
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema) as w:
        w.write_table(table)
    return sink.getvalue().to_pybytes()


def found_in(dictionary: pa.Array, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(places in ``words``, ascending, places in ``dictionary``) of what both hold; neither repeats.  The hash table is made of ``words``: a block's are few
    against a dictionary's."""
    import pyarrow.compute as pc

    at = pc.index_in(dictionary, value_set=words)
    held = np.flatnonzero(at.is_valid().to_numpy(zero_copy_only=False))
    places = at.drop_null().to_numpy()
    order = np.argsort(places, kind="stable")
    return places[order], held[order]


def looked_up(coded: DataFrame, frequent: pa.Table) -> DataFrame:
    """The blocks with the open words that are in ``frequent`` as ``known``: their places among the open words and their ids; the others stay open."""
    shared = coded.sparkSession.sparkContext.broadcast(whole(frequent))
    del frequent
    tidy()

    def run(batches):
        table = pa.ipc.open_stream(shared.value).read_all()
        dictionary = table.column("word").chunk(0) if table.num_rows else pa.array([], pa.string())
        lists = table.column("ids").chunk(0) if table.num_rows else pa.array([], INTS)
        for batch in batches:
            for k in range(batch.num_rows):
                row = batch.slice(k, 1)
                words = row.column("open")[0].values
                known_at, held = found_in(dictionary, words)
                made = [words.take(pa.array(others(known_at, len(words)))), pa.array(known_at, pa.int32()), lists.take(pa.array(held))]
                made = [pa.ListArray.from_arrays(pa.array([0, len(x)], pa.int32()), x) for x in made]
                names = ["ids", "sizes", "codes", "done_at", "done"]
                yield pa.RecordBatch.from_arrays([*(row.column(n) for n in names), *made], [*names, "open", "known_at", "known"])
        del table, dictionary, lists
        tidy()

    kept = {f.name: f.dataType.simpleString() for f in coded.schema}
    columns = ", ".join(f"{n} {kept[n]}" for n in ("ids", "sizes", "codes", "done_at", "done", "open"))
    return coded.mapInArrow(run, f"{columns}, known_at array<int>, known array<array<int>>")


def others(at: np.ndarray, count: int) -> np.ndarray:
    """The numbers below ``count`` that ``at`` lacks."""
    left = np.ones(count, bool)
    left[at] = False
    return np.flatnonzero(left)


def assembled(blocks: DataFrame, id_type: str, digest: bool) -> DataFrame:
    """``id, ids`` (``ids_sha256`` beside them with ``digest``): the words' ids in the places of the texts, block by block."""

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                row = batch.slice(k, 1)
                (done, done_n), (known, known_n), (folded, folded_n) = (flat(row.column(n)[0].values) for n in ("done", "known", "open"))
                done_at, known_at = (row.column(f"{n}_at")[0].values.to_numpy() for n in ("done", "known"))
                todo = others(done_at, len(done_n) + len(known_n) + len(folded_n))  # what was open after the split
                values, used = np.concatenate((done, known, folded)).astype(np.int32), 0
                start, size = np.zeros(len(todo) + len(done_at), np.int32), np.zeros(len(todo) + len(done_at), np.int32)
                for at, n in ((done_at, done_n), (todo[known_at], known_n), (todo[others(known_at, len(todo))], folded_n)):
                    size[at] = n
                    start[at] = used + np.cumsum(n) - n
                    used += int(n.sum())
                texts, counts = row.column("ids")[0].values, row.column("sizes")[0].values.to_numpy().astype(np.int64)
                for a, raw in zip(range(0, len(texts), GROUP), row.column("codes")[0].values.to_pylist(), strict=True):
                    words = np.concatenate(([0], np.cumsum(counts[a : a + GROUP])))
                    c = unpacked(raw, int(words[-1]))
                    n = size[c]
                    to = np.concatenate(([0], np.cumsum(n, dtype=np.int64)))
                    ids = values[np.repeat(start[c] - to[:-1], n) + np.arange(to[-1])]
                    ends = to[words]
                    made = [texts.slice(a, GROUP), pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids))]
                    if digest:
                        made.append(pa.array([hashlib.sha256(ids[i:j].astype("<u4", copy=False)).hexdigest() for i, j in zip(ends[:-1], ends[1:], strict=True)], pa.string()))
                    yield pa.RecordBatch.from_arrays(made, ["id", "ids", "ids_sha256"][: len(made)])
        tidy()

    return blocks.mapInArrow(run, f"id {id_type}, ids array<int>" + ", ids_sha256 string" * digest)


def encode(docs: DataFrame, ranks: dict[bytes, int], pattern: str, id_col: str = "doc_id", text_col: str = "text", digest: bool = False, shape=None, block_words: int = BLOCK_WORDS, block_bytes: int = BLOCK_BYTES, dictionary_words: int = DICTIONARY_WORDS) -> DataFrame:
    """``id_col, ids array<int>`` for each row, with ``digest`` also ``ids_sha256``, as a table in the shared folder; ``shape`` may make other columns of them first."""
    spark = docs.sparkSession
    texts = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    with arrow_rows(spark, SPLIT_ROWS):
        coded = stored(split_texts(texts, ranks, pattern, block_words, block_bytes), "bpe-coded")
    maps = rank_literal(ranks)
    with short_plans(spark):
        frequent = frequent_words(coded, maps, dictionary_words)
    tidy_driver(spark)  # a plan with the rank map leaves over 100 MB of garbage
    with short_plans(spark), arrow_rows(spark, 1):  # a block is a wide row
        blocks = looked_up(coded, frequent)
        del frequent
        blocks = blocks.withColumn("open", bound(maps, lambda m: F.transform("open", lambda w: merged_ids(w, m))))
        made = assembled(blocks, texts.schema["id"].dataType.simpleString(), digest).withColumnRenamed("id", id_col)
        made = stored(shape(made) if shape else made, "bpe-ids")
    discard(coded)
    tidy_driver(spark)
    return made


def encode_texts(docs: DataFrame, ranks: dict[bytes, int], pattern: str, **how) -> DataFrame:
    """``id, ids array<int>, decoded binary`` for each row."""
    return encode(docs, ranks, pattern, **how).withColumn("decoded", decoded_bytes(F.col("ids"), ranks))


@cache
def vocabulary(name: str = "byte_bpe_multi_50k.tiktoken"):
    """(ranks, pattern) of an installed public vocabulary file."""
    from trajagg import _tokenizer_assets

    return read_ranks(str(_tokenizer_assets.path(name))), _tokenizer_assets.PATTERN


def tokens(docs: DataFrame, with_ids: bool = True, **how) -> DataFrame:
    """``doc_id, ids, n_tokens, ids_sha256, decoded_sha256`` for each row; without ``ids`` on demand."""
    ranks, pattern = vocabulary()

    def shape(made: DataFrame) -> DataFrame:
        digests = (F.size("ids").cast("long").alias("n_tokens"), "ids_sha256", F.sha2(decoded_bytes(F.col("ids"), ranks), 256).alias("decoded_sha256"))
        return made.select(made.columns[0], *["ids"] * with_ids, *digests)

    return encode(docs, ranks, pattern, digest=True, shape=shape, **how)


def token_digests(docs: DataFrame, **how) -> DataFrame:
    """``doc_id, n_tokens, ids_sha256, decoded_sha256`` for each row."""
    return tokens(docs, with_ids=False, **how)


def op7_byte_bpe(spark, sf_dir):
    return token_digests(documents(spark, sf_dir))
