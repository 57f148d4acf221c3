"""The training-data operators against brute force, exact round trips and held-out accuracy, on small tables with every edge case."""

import collections
import gc
import hashlib
import itertools
import random
import re
import time
import zlib
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from trajagg.llm import byte_bpe, chat, common, exact_dedup, fingerprints, hashing, licenses, mixing, near_dedup, queries, repeats, suffix_array, toxicity, url_filter

WORD = re.compile(r"[^\x20\x09-\x0D]+")
FOLD = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
ODD = [
    (1, None, "a"), (2, "", "b"), (3, "one", None), (4, "ONE", "a"), (5, " \t\n ", "a"), (6, "x " * 3000, "c"), (6, "x " * 3000, "c"), (7, "é日本 naïve\u00a0text", "b"), (None, "null id", "a"),
    (8, "the same  text", "a"), (9, "the same\ttext", "b"), (10, "a" * 900, "c"), (11, "<|endoftext|> don't", "a"),
]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, ties, repeated rows, and columns whose names clash with the operators' own."""
    rows = [(i, t, s, k, "w", 1.5) for k, (i, t, s) in enumerate(ODD)]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, id long, name string, n double").repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], "doc_id long, text string, source string")


@pytest.fixture(scope="module")
def texts(spark):
    """Texts with copies, near copies and shared passages."""
    rnd = random.Random(4)
    vocabulary = ["".join(rnd.choice("abcdefgh") for _ in range(rnd.randint(2, 7))) for _ in range(150)]
    make = lambda n: " ".join(rnd.choice(vocabulary) for _ in range(n))
    passage, out = make(70), []
    for k in range(150):
        t = make(rnd.randint(1, 120))
        kind = k % 6
        if kind == 1 and out:
            t = out[rnd.randrange(len(out))]
        elif kind == 2 and out:
            w = out[rnd.randrange(len(out))].split()
            w[rnd.randrange(len(w))] = "edit"
            t = " ".join(w)
        elif kind == 3:
            t = make(20) + " " + passage + " " + make(15)
        out.append(t)
    return list(enumerate(out))


def frame(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string").repartition(4)


# ---- 1 mixing ----


def test_seats_are_the_highest_quotients():
    rnd = random.Random(1)
    for _ in range(60):
        votes = [rnd.choice([0, 1, 2, 5, rnd.random() * 50]) for _ in range(rnd.randint(1, 8))]
        seats, most = rnd.randint(0, 60), [rnd.randint(0, 30) for _ in votes]
        got = mixing.sainte_lague(votes, seats, most)
        quotients = sorted((v / (2 * k + 1) for v, m in zip(votes, most) if v > 0 for k in range(m)), reverse=True)[:seats]
        assert sum(got) == len(quotients) and all(g <= m for g, m in zip(got, most))
        assert sorted((v / (2 * k + 1) for v, g in zip(votes, got) for k in range(g)), reverse=True) == pytest.approx(quotients)


def test_targets_stop_at_three_sizes():
    t = mixing.targets([10, 100, 100], [5, 2, 1])
    assert t == pytest.approx([30, 120, 60]) and sum(t) == pytest.approx(210)


def test_mix_nears_its_targets_and_repeats(spark):
    rnd = random.Random(2)
    rows = [(i, "w " * rnd.randint(0, 60), f"s{rnd.choice([0, 0, 0, 1, 2, 3])}") for i in range(3000)] + [(9000, "w " * 50, None)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    a = mixing.mix_sources(d.repartition(3)).collect()
    b = mixing.mix_sources(d.repartition(7)).collect()
    assert {(r["doc_id"], r["taken"]) for r in a} == {(r["doc_id"], r["taken"]) for r in b}
    took, size = collections.Counter(), collections.Counter()
    for r in a:
        assert 0 <= r["taken"] <= 3 * r["size"] and r["size"] == len(rows[r["doc_id"]][1].split() if r["doc_id"] < 9000 else rows[-1][1].split())
        took[r["source"]] += r["taken"]
        size[r["source"]] += r["size"]
    want = mixing.targets([size[s] for s in ("s0", "s1", "s2", "s3", None)], [5, 2, 1, 5, 2])
    for s, t in zip(("s0", "s1", "s2", "s3", None), want):
        assert abs(took[s] - t) <= max(2, 0.02 * t)


def test_mix_edges(odd, none):
    rows = mixing.mix_sources(odd).collect()
    assert len(rows) == len(ODD) and all(r["taken"] == 0 for r in rows if r["size"] == 0)
    assert mixing.mix_sources(none).count() == 0
    assert mixing.apply_mix(odd).columns == odd.columns


# ---- 2 urls ----


def judge(url, rules, default="allow"):
    rest = url.split("://", 1)[1] if url is not None and "://" in url else ""
    host = re.match(r"[^/?#]*", rest)[0].translate(FOLD)
    path = re.match(r"[^?#]*", rest[len(re.match(r"[^/?#]*", rest)[0]) :])[0]
    fit = [(len(h + p), len(h), h + p, v) for h, p, v in rules if h and (host == h or host.endswith("." + h)) and path.startswith(p)]
    return host, path, max(fit)[2] if fit else None, max(fit)[3] if fit else default


def test_rules_by_brute_force(spark):
    rnd = random.Random(3)
    labels = ["a", "b", "com", "a-b", "x", "www"]
    hosts = [".".join(rnd.choice(labels) for _ in range(rnd.randint(1, 4))) for _ in range(80)]
    paths = ["", "/", "/en", "/en/", "/en/x", "/fr/"]
    rules = list({(rnd.choice(hosts), rnd.choice(paths[1:])): rnd.choice(["allow", "block"]) for _ in range(40)}.items())
    rules = [(h, p, v) for (h, p), v in rules]
    urls = [f"http{rnd.choice(['', 's'])}://{rnd.choice(hosts).upper() if k % 5 == 0 else rnd.choice(hosts)}{rnd.choice(paths)}{rnd.choice(['', '?q=1', '#t'])}" for k in range(500)]
    urls += [None, "", "no scheme", "://", "http://", "http://COM", "x://a?b/c", urls[0], urls[0]]
    d = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge_urls(d, spark.createDataFrame(rules, "host string, path string, verdict string")).collect()}
    assert got == {k: judge(u, rules) for k, u in enumerate(urls)}
    assert url_filter.judge_urls(d.limit(0), spark.createDataFrame(rules, "host string, path string, verdict string")).count() == 0
    empty = url_filter.judge_urls(d, spark.createDataFrame([], "host string, path string, verdict string"))
    assert {r["verdict"] for r in empty.collect()} == {"allow"}


# ---- 3 chat ----


def test_quotes_are_linked_and_left_out(spark):
    talk = [
        (1, 0, "user", "How does it work?\nTell me more"), (1, 1, "assistant", "It works by magic."), (1, 2, "user", "> how DOES it   work?\n> Tell me more\nI meant this"),
        (1, 3, "user", ">> How does it work?\n>> Tell me more\n> I meant this\nok"), (1, 4, "user", "> never said\nwhat"), (2, 0, None, None), (2, 0, None, None), (None, 1, "user", "> x\ny"), (3, 0, "user", ">"),
    ]
    d = spark.createDataFrame([(*t, 1) for t in talk], "conv_id long, turn long, role string, text string, body int")
    got = {(r["conv_id"], r["turn"]): r for r in chat.linked(d).collect()}
    assert got[1, 2]["parent_turn"] == 0 and got[1, 2]["body"] == "I meant this" and got[1, 2]["n_linked"] == 1
    assert got[1, 3]["parent_turn"] == 2 and got[1, 3]["root_turn"] == 0 and got[1, 3]["quote_level"] == 2 and got[1, 3]["n_quotes"] == 2 and got[1, 3]["n_linked"] == 2
    assert got[1, 4]["parent_turn"] is None and got[1, 4]["body"] == "what" and got[2, 0]["body"] == "" and got[3, 0]["body"] == ""
    assert chat.linked(d).count() == len(talk)
    whole = {r["conv_id"]: r["rendered"] for r in chat.conversations(d).filter("conv_id = 1 and part = 0").collect()}
    assert whole[1].index("I meant this") < whole[1].index("ok<|end|>") < whole[1].index("magic") and ">" not in whole[1].replace("<|start|>", "").replace("<|end|>", "")
    assert chat.linked(d.limit(0)).count() == 0


LONG = "First part one\nFirst part two\n\nSecond part one\nSecond part two\nThe end"


def test_quotes_of_some_lines_are_linked(spark):
    talk = [
        (1, 0, "user", LONG), (1, 1, "user", "Second part one\nother\nSecond part two"), (1, 2, "user", "> first PART one\n> First part  two\nyes\n> Second part one\n> Second part two\nno"),
        (1, 3, "user", "> First part two\n>\n> Second part one\nmaybe"), (1, 4, "user", "> First part one\n> Second part one\nx"), (2, 1, "user", "> First part one\n> First part two\ny"),
        (None, 0, "user", LONG), (None, 1, "user", "> Second part two\n> The end\nz"), (3, 0, "user", "> First part one\n> First part two\nw"), (3, 1, "user", LONG),
    ]
    got = {(r["conv_id"], r["turn"]): (r["n_quotes"], r["n_linked"], r["parent_turn"]) for r in chat.linked(spark.createDataFrame(talk, "conv_id long, turn long, role string, text string")).collect()}
    assert got[1, 2] == (2, 2, 0) and got[1, 3] == (1, 1, 0) and got[None, 1] == (1, 1, 0)
    assert got[1, 4] == (1, 0, None) and got[2, 1] == (1, 0, None) and got[3, 0] == (1, 0, None)


def test_long_threads_keep_their_order(spark):
    talk = [(1, 0, "user", "Root")] + [(1, k, "user", f"> Root\nreply {k}") for k in range(1, 1000)]
    d = spark.createDataFrame(talk, "conv_id long, turn long, role string, text string").repartition(5)
    parts = sorted(chat.conversations(d).collect(), key=lambda r: r["part"])
    assert sum(r["n_messages"] for r in parts) == 1000 and max(r["n_messages"] for r in parts) <= chat.PART
    assert re.findall(r"reply (\d+)", "".join(r["rendered"] for r in parts)) == [str(k) for k in range(1, 1000)]


def test_conversations_same_as_sql_on_chains(spark, tmp_path):
    import duckdb

    from tests.conftest import same

    rnd = random.Random(3)
    talk = [(c, k, rnd.choice(["user", "assistant", None]), f"First {k}\nSecond {k}\nThird {k}") for c in (1, 2, None) for k in range(70)]
    for n, (c, k, role, text) in enumerate(talk):
        if k and rnd.random() < 0.8:
            q, run = rnd.randrange(k), rnd.choice([("First",), ("First", "Second"), ("Second", "Third"), ("First", "Third"), ("First", "Second", "Third")])
            talk[n] = (c, k, role, "".join(f"{'>' * rnd.choice([1, 1, 2])} {x.upper()}  {q}\n" for x in run) + text)
    talk += [(3, 0, None, None), (3, None, "user", "> a\nb"), (1, 5, "user", "again"), (1, 5, "user", "again")]
    spark.createDataFrame(talk, "conv_id long, turn long, role string, text string").repartition(4).write.parquet(str(tmp_path / "conversations.parquet"))
    c = duckdb.connect()
    c.sql(f"create view conversations as select * from '{tmp_path}/conversations.parquet/*.parquet'")
    for name in ("op3_chat_conversations", "op3_chat_format", "op3_chat_quoted"):
        same(queries.queries()[name](spark, str(tmp_path)), c.sql(queries.oracle_sql()[name]))


# ---- 4 fingerprints ----


def test_next_and_edited_texts(spark, texts, odd, none):
    got = {r["doc_id"]: r for r in fingerprints.with_next(frame(spark, texts)).collect()}
    for (i, t), (_, u) in zip(texts, texts[1:] + texts[:1]):
        e, r = fingerprints.edited(t, u), got[i]
        assert r["n_chars"] == len(t) and r["edited_sha256"] == hashlib.sha256(e.encode()).hexdigest()
        a, b, c = (fingerprints.fingerprint(h) for h in hashing.text_shingles(pa.array([t, e, u]), 5))
        assert (r["fingerprint"], r["edited_fingerprint"]) == (a, b) and (r["near_edited"], r["near_next"]) == (fingerprints.likeness(a, b), fingerprints.likeness(a, c))
    assert fingerprints.with_next(odd).count() == len(ODD) and fingerprints.with_next(none).count() == 0


def test_sketch_estimates():
    words = [f"w{k}" for k in range(6000)]
    a, b = hashing.text_shingles(pa.array([" ".join(words[:4000]), " ".join(words[2000:])]), 5)
    x, y = fingerprints.fingerprint(a), fingerprints.fingerprint(b)
    assert fingerprints.likeness(x, y) == pytest.approx(1 / 3, abs=0.06) and fingerprints.containment(x, y) == pytest.approx(0.5, abs=0.06)
    assert fingerprints.merge(x, y) == fingerprints.fingerprint(np.union1d(a, b))


# ---- 5 near copies ----


def sets_of(rows, k):
    out = {}
    for i, t in rows:
        w = WORD.findall((t or "").translate(FOLD))
        out[i] = frozenset(tuple(w[j : j + k]) for j in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])
    return out


def components_of(rows, k, percent):
    s = sets_of(rows, k)
    up = {i: i for i in s}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in itertools.combinations(s, 2):
        both = len(s[a] & s[b])
        if both and 100 * both >= percent * (len(s[a]) + len(s[b]) - both):
            x, y = root(a), root(b)
            up[max(x, y)] = min(x, y)
    return {i: (len(s[i]), root(i)) for i in s}


@pytest.mark.parametrize("k, percent, rounds", [(3, 85, 2), (5, 80, 0)])
def test_near_groups_by_brute_force(spark, texts, k, percent, rounds):
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_groups(frame(spark, texts), k, percent, rounds=rounds).collect()}
    assert got == components_of(texts, k, percent)


@pytest.mark.parametrize("rounds", [0, 1])
def test_near_groups_cut_finer(spark, texts, rounds):
    """Groups above a block of two members meet again in groups that share more bands."""
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_groups(frame(spark, texts), 3, 85, rounds=rounds, block=2).collect()}
    assert got == components_of(texts, 3, 85)


def bandless(spark, seeds=(64, 5298)):
    """Pairs of texts at exactly 0.8 (16 of 20 shingles of five words) whose registers share no band, with copies of other words around them."""
    rows = []
    for seed in seeds:
        rnd = random.Random(seed)
        words = [f"w{rnd.randrange(10**6)}" for _ in range(24)]
        rows += [" ".join(words), " ".join(words[:-4]), " ".join(words[:12] + ["other"] * 12)]
    return list(enumerate(rows))


def test_near_links_without_a_band(spark):
    """Links that no band shows are found by their prefixes."""
    rows = bandless(spark)
    sets = hashing.text_shingles(pa.array([t for _, t in rows]), 5)
    keys = near_dedup.band_keys(np.stack([near_dedup.filled(near_dedup.registers(s)) for s in sets]))
    assert not (keys[0] == keys[1]).any() and not (keys[3] == keys[4]).any()
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_groups(frame(spark, rows), 5, 80).collect()}
    assert got == components_of(rows, 5, 80) and got[1][1] == 0 and got[4][1] == 3
    kept = {r["doc_id"] for r in near_dedup.drop_near_copies(frame(spark, rows)).collect()}
    assert kept == {0, 2, 3, 5}


@pytest.mark.parametrize("k, percent, listed", [(3, 85, 0), (3, 85, 1 << 18), (5, 80, 5)])
def test_prefixes_alone_find_every_link(spark, texts, monkeypatch, k, percent, listed):
    """Without any band the result is the same, whatever is taken as common and however small the blocks are."""
    monkeypatch.setattr(near_dedup, "LISTED", listed)
    monkeypatch.setattr(near_dedup, "keyed", lambda reps: reps.select(F.col("rep").alias("key"), "rep"))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_groups(frame(spark, texts), k, percent, block=3).collect()}
    assert got == components_of(texts, k, percent)


def test_prefixes_know_rare_from_shared_over_all_rows(spark):
    """Six texts each share their first shingle, in a table of which a sample of 10,000 rows would miss many: prefixes hold shingles of one text."""
    rnd = random.Random(4)
    word = lambda: f"w{rnd.randrange(10**9)}"
    rows = []
    for _ in range(4000):
        opening = [word() for _ in range(3)]
        rows += [" ".join(opening + [word() for _ in range(4)]) for _ in range(6)]
    first = near_dedup.sketches(frame(spark, list(enumerate(rows))), 3, 85, "doc_id", "text").select(F.explode("first").alias("key"))
    assert first.count() == len(rows) and first.groupBy("key").count().filter("count > 1").count() <= 40


def test_near_edges(odd, none):
    rows = near_dedup.near_groups(odd).collect()
    assert len(rows) == len(ODD) and {r["component_id"] for r in rows if r["doc_id"] in (3, 4)} == {3}
    assert all(r["kept"] and r["n_shingles"] == 0 for r in rows if r["doc_id"] in (1, 2, 5))
    assert near_dedup.near_groups(none).count() == 0


def test_register_estimate():
    rnd = np.random.default_rng(1)
    pool = np.unique(rnd.integers(0, 1 << 63, 3000, dtype=np.uint64) * np.uint64(2))
    a, b = pool[:2000], pool[500:2500]
    x, y = near_dedup.registers(a), near_dedup.registers(b)
    assert near_dedup.estimate(x[None], y[None], 2000, 2000)[0] == pytest.approx(0.6, abs=0.2)
    few = near_dedup.filled(near_dedup.registers(a[:5]))
    assert (few != 0).all() and len(set(few.tolist())) <= 5


# ---- 6 toxicity ----


def test_toxicity_is_learnt_and_held_out(spark, odd, none):
    rnd = random.Random(6)
    words = [f"w{k}" for k in range(400)]
    rows = []
    for i in range(700):
        t = [rnd.choice(words) for _ in range(40)]
        bad = i % 4 == 0
        for _ in range(3 * bad):
            t[rnd.randrange(40)] = rnd.choice(["idiot", "moron", "scum"])
        rows.append((i, " ".join(t), int(bad)))
    d = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    labels = d.select("doc_id", "toxic").unionByName(spark.createDataFrame([(None, 1), (3, None)], "doc_id long, toxic int"))
    got = {r["doc_id"]: r for r in toxicity.toxicity(d, labels).collect()}
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) for i in got)
    held = [(got[i]["predicted"], y) for i, _, y in rows if got[i]["held_out"]]
    assert sum(p == y for p, y in held) >= 0.95 * len(held)
    kept = toxicity.drop_toxic(d, labels)
    assert kept.columns == d.columns and kept.count() == sum(1 - r["predicted"] for r in got.values())
    for r in toxicity.toxicity(odd, labels.limit(0)).collect():
        assert 0 <= r["score"] < 0.5
    assert toxicity.toxicity(none, labels).count() == 0


# ---- 7 byte pairs ----


def test_bytes_as_the_library_has_them(spark, odd, none, texts):
    import tiktoken

    ranks, pattern = byte_bpe.vocabulary()
    library = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    more = ["a" * 3000, "xyzzy" * 50, "  \t \n\n x", "don't we'll I'm", "日本語テキスト и русский", "1234567 3.14", "\u2028a\u0085b\u00a0 c", "ﬁ Ǆ ẞ"]
    rows = [(k, t) for k, t in enumerate([t for _, t, _ in ODD] + more + [t for _, t in texts[:40]])]
    for words in (3, 100_000):  # many blocks and one
        for r in byte_bpe.encode_texts(frame(spark, rows), ranks, pattern, block_words=words).collect():
            t = rows[r["doc_id"]][1] or ""
            assert r["ids"] == library.encode_ordinary(t) and bytes(r["decoded"]) == t.encode()
    ids = spark.createDataFrame([(library.encode_ordinary("Hello wörld"),)], "ids array<int>")
    assert bytes(ids.select(byte_bpe.decoded_bytes(F.col("ids"), ranks).alias("b")).first()["b"]) == "Hello wörld".encode()
    assert byte_bpe.token_digests(odd).count() == len(ODD) and byte_bpe.token_digests(none).count() == 0


def test_frequent_words_are_read_where_they_lie():
    """The words' table comes to a worker as one run of its final types, and the look-up gives what a dictionary of Python gives."""
    parts = pa.chunked_array([["the", "of"], ["and", "é", "zu"]]), pa.chunked_array([[[1], [2, 3]], [[4], [5], [6, 7, 8]]], pa.list_(pa.field("element", pa.int32())))
    raw = byte_bpe.whole(pa.table(parts, names=["word", "ids"]))
    table = pa.ipc.open_stream(raw).read_all()
    assert table.column("word").num_chunks == 1 and table.column("ids").type == byte_bpe.INTS
    assert pa.ipc.open_stream(byte_bpe.whole(pa.table({"word": pa.array([], pa.string()), "ids": pa.array([], byte_bpe.INTS)}))).read_all().num_rows == 0
    words = pa.array(["zu", "x", "of", "é", "y"])
    places, held = byte_bpe.found_in(table.column("word").chunk(0), words)
    assert places.tolist() == [0, 2, 3] and held.tolist() == [4, 1, 3]
    assert all(len(x) == 0 for x in byte_bpe.found_in(table.column("word").chunk(0), words[:0]))


# ---- 8 exact copies ----


@pytest.mark.parametrize("bits, block", [(64, 4096), (3, 5), (64, 7)])
def test_names_tell_texts_apart(spark, texts, bits, block):
    got = {r["doc_id"]: r for r in exact_dedup.exact_groups(frame(spark, texts), hash_bits=bits, block_bytes=block).collect()}
    groups = collections.defaultdict(list)
    for i, t in texts:
        groups[re.sub(r"[\x20\x09-\x0D]+", " ", t)].append(i)
    for t, ids in groups.items():
        for i in ids:
            assert (got[i]["keep_id"], got[i]["group_size"], got[i]["kept"]) == (min(ids), len(ids), i == min(ids)) and got[i]["text_sha256"] == hashlib.sha256(t.encode()).hexdigest()


def test_exact_edges(odd, none):
    rows = exact_dedup.exact_groups(odd).collect()
    assert len(rows) == len(ODD)
    size = {r["doc_id"]: r["group_size"] for r in rows}
    assert (size[1], size[2], size[5], size[6], size[8]) == (2, 2, 1, 2, 2)
    assert exact_dedup.exact_groups(none).count() == 0 and exact_dedup.drop_exact_copies(odd).columns == odd.columns


# ---- 9 licences ----


def test_licences_in_texts(spark, odd, none):
    rnd = random.Random(9)
    noise = lambda n: " ".join("".join(rnd.choice("mnopqr") for _ in range(5)) for _ in range(n))
    rows, want = [], {}
    for k, (name, text) in enumerate(sorted(licenses.TEMPLATES.items())):
        for shift in range(9):
            i = k * 20 + shift
            rows.append((i, f"{noise(30 + shift)} {text.upper() if shift % 2 else text} {noise(25)}"))
            want[i] = name
        w = text.split()
        w[len(w) // 2 :] = noise(len(w) - len(w) // 2).split()
        rows.append((k * 20 + 15, " ".join(w)))
    got = {r["doc_id"]: r for r in licenses.scan(frame(spark, rows)).collect()}
    for i, name in want.items():
        assert name in got[i]["licenses"].split(",") and got[i]["containment"] == 1.0, (i, name)
    assert all(sorted(licenses.TEMPLATES)[i // 20] not in got[i]["licenses"].split(",") for i in got if i % 20 == 15 and i // 20 != 2)
    assert {r["licenses"] for r in licenses.scan(odd).collect()} == {""} and licenses.scan(none).count() == 0


def test_no_licence_is_missed(spark):
    """Unchanged notices, and copies that hold just enough, in random words: each is found with the share that brute force counts."""
    rnd = random.Random(70)
    noise = lambda n: ["".join(rnd.choice("mnopqr") for _ in range(5)) for _ in range(n)]
    grams = lambda words: {tuple(words[j : j + 5]) for j in range(len(words) - 4)}
    rows, want = [], {}
    for name, text in sorted(licenses.TEMPLATES.items()):
        w = re.findall("[a-z0-9]+", text.lower())
        for k in range(60):
            cut = k % 3 and (len(w) - 4) // 5
            held = w if not cut else w[cut:] if k % 3 == 1 else w[:-cut]
            words = noise(rnd.randrange(5, 60)) + held + noise(rnd.randrange(5, 60))
            want[len(rows)] = (name, len(grams(words) & grams(w)) / len(grams(w)))
            rows.append((len(rows), " ".join(words)))
    got = {r["doc_id"]: r for r in licenses.scan(frame(spark, rows)).collect()}
    missed = [(i, name, share) for i, (name, share) in want.items() if share >= 0.8 and (name not in got[i]["licenses"].split(",") or got[i]["containment"] < share)]
    assert sum(share >= 0.8 for _, share in want.values()) > 400 and not missed


# ---- 10 repeats ----


def cut(rows, length):
    count = collections.Counter()
    data = [(i, (t or "").encode()) for i, t in rows]
    for _, b in data:
        count.update(b[j : j + length] for j in range(len(b) - length + 1))
    out = []
    for i, b in data:
        gone = bytearray(len(b))
        for j in range(len(b) - length + 1):
            if count[b[j : j + length]] > 1:
                gone[j : j + length] = b"\1" * length
        spans = sum(1 for k in range(len(b)) if gone[k] and (k == 0 or not gone[k - 1]))
        kept = bytes(x for x, g in zip(b, gone) if not g)
        out.append((i, len(b), len(b) - len(kept), spans, hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("how", [{}, dict(length=40, gram=8, step=7, group=4), dict(length=40, gram=8, step=7, group=1000)])
def test_repeats_by_brute_force(spark, texts, how):
    rows = texts[:90] + [(i, t) for i, t, _ in ODD] + [(700, "ab" * 300), (701, "é" * 400), (702, "y" * 199), (703, "y" * 199)]
    got = repeats.remove_repeats(frame(spark, rows), repeats.digest, "n_bytes long, n_removed long, n_spans long, kept_sha256 string", **how).collect()
    assert collections.Counter(map(tuple, got)) == collections.Counter(cut(rows, how.get("length", 200)))


def test_suffix_arrays():
    rnd = np.random.default_rng(0)
    for k in range(120):
        t = np.append(rnd.integers(1, 1 + (k % 5 + 1), rnd.integers(1, 80)), 0)
        if k % 7 == 0:
            t = np.append(np.tile(t[:-1], 3), 0)
        sa = suffix_array.induced_sort(t)
        assert sa.tolist() == sorted(range(len(t)), key=lambda i: t[i:].tolist())
        common = suffix_array.common_prefixes(t, sa, 9)
        for a, b in zip(sa[:-1], sa[1:]):
            n = 0
            while n < 9 and max(a, b) + n < len(t) and t[a + n] == t[b + n]:
                n += 1
            assert common[b] == n
    t = np.append(rnd.integers(1, 4, 9000), 0)
    b = t.astype(np.uint8).tobytes()
    assert suffix_array.induced_sort(t).tolist() == sorted(range(len(t)), key=lambda i: b[i:])


def test_repeats_of_nothing(none):
    assert repeats.kept_texts(none).count() == 0


# ---- queries ----


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_same_as_sql(spark, sf, duck, name):
    from tests.conftest import same

    same(queries.queries()[name](spark, sf), duck.sql(queries.oracle_sql()[name]))


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, seen = docs.columns, docs.count()
    for name, stage in p.STAGES[:-1]:
        docs = stage(spark, docs, sf).cache()
        assert docs.columns == columns and 0 < docs.count() <= (seen if name != "mixing" else 3 * seen)
        if name == "exact_dedup":
            assert docs.select(F.regexp_replace("text", r"[\x20\x09-\x0D]+", " ")).distinct().count() == docs.count()
        seen = docs.count()
    assert p.run(spark, sf).count() == seen


def test_cores_of_one_hash_are_told_apart():
    data = np.frombuffer(b"abcXabcYabdXabcX", np.uint8)
    digits = np.stack(repeats.same_cores(data, np.array([0, 4, 8, 12]), np.array([7, 7, 7, 9]), 3), axis=1).tolist()
    assert digits[0] == digits[1] != digits[2] and digits[3] not in digits[:3]


# ---- brute force for what SQL cannot express ----


def shares(sizes, weights, most=3):
    """Targets by plain water-filling: whoever would pass its limit gets the limit, until nobody does."""
    total, left, target = sum(sizes), dict(enumerate(weights)), {}
    while left:
        rest = total - sum(target.values())
        over = [k for k in left if rest * left[k] / sum(left.values()) > most * sizes[k]]
        if not over:
            target.update({k: rest * w / sum(left.values()) for k, w in left.items()})
            break
        for k in over:
            target[k] = most * sizes[k]
            del left[k]
    return [target[k] for k in range(len(sizes))]


def test_targets_by_brute_force():
    rnd = random.Random(8)
    for _ in range(200):
        sizes = [rnd.choice([0, 1, 10, 500, 10**6, rnd.randint(1, 10**4)]) for _ in range(rnd.randint(1, 9))]
        weights = [(5.0, 2.0, 1.0)[k % 3] for k in range(len(sizes))]
        assert mixing.targets(sizes, weights, 3) == pytest.approx(shares(sizes, weights))


def test_training_by_brute_force():
    """The vectorised learner against one that walks every coordinate by itself."""
    rnd = np.random.default_rng(3)
    rows = [np.unique(rnd.integers(0, 40, rnd.integers(0, 9))).astype(np.int32) for _ in range(60)]
    labels = np.array([float(3 in r or 7 in r) for r in rows])
    how = dict(epochs=3, alpha=0.7, beta=1.0, l1=0.4, l2=0.1)
    places, weights, bias = toxicity.train(rows, labels, dimensions=64, seed=2, **how)
    z, n = [0.0] * 65, [0.0] * 65  # the last is the intercept, free of penalties
    turn = np.random.default_rng(2)

    def weight(i):
        if i == 64:
            return -z[i] / ((how["beta"] + n[i] ** 0.5) / how["alpha"])
        if abs(z[i]) <= how["l1"]:
            return 0.0
        return -(z[i] - (how["l1"] if z[i] > 0 else -how["l1"])) / ((how["beta"] + n[i] ** 0.5) / how["alpha"] + how["l2"])

    for _ in range(how["epochs"]):
        for k in turn.permutation(len(rows)):
            x = [*rows[k].tolist(), 64]
            w = {i: weight(i) for i in x}
            g = 1 / (1 + np.exp(-sum(w.values()))) - labels[k]
            for i in x:
                sigma = ((n[i] + g * g) ** 0.5 - n[i] ** 0.5) / how["alpha"]
                z[i] += g - sigma * w[i]
                n[i] += g * g
    want = {i: weight(i) for i in range(64) if weight(i)}
    assert places.tolist() == sorted(want) and weights.tolist() == pytest.approx([want[i] for i in sorted(want)]) and bias == pytest.approx(weight(64))


def plain_fingerprint(text, k=5, scale_bits=fingerprints.SCALE_BITS):
    """Every distinct shingle's hash, one by one with Python integers, kept under the threshold."""
    words = [w.translate(FOLD).encode() for w in WORD.findall(text)]
    mask, base = (1 << 64) - 1, int(hashing.BASE)

    def spread(x):
        x ^= x >> 30
        x = x * 0xBF58476D1CE4E5B9 & mask
        x ^= x >> 27
        x = x * 0x94D049BB133111EB & mask
        return x ^ x >> 31

    def word(w):
        return spread(sum((c + 1) * pow(base, i, 1 << 64) for i, c in enumerate(w)) + len(w) & mask)

    def shingle(ws):
        acc = 0
        for w in ws:
            acc = acc * base + word(w) & mask
        return spread(acc + len(ws) & mask)

    sets = {shingle(words[i : i + k]) for i in range(len(words) - k + 1)} if len(words) >= k else {shingle(words)} if words else set()
    kept = sorted({h >> (32 - scale_bits) for h in sets if h < 1 << (64 - scale_bits)})
    return "".join(f"{h:08x}" for h in kept) or "-" + (f"{min(sets):016x}" if sets else "")


def test_fingerprints_by_brute_force(spark, texts):
    rows = texts[:40] + [(900, "a B c d e f g"), (901, "one"), (902, "  "), (903, None)]
    got = {r["doc_id"]: r["fingerprint"] for r in fingerprints.fingerprints(frame(spark, rows)).collect()}
    marks = {i: plain_fingerprint(t or "") for i, t in rows}
    assert got == marks
    x, y = ({h[k : k + 8] for k in range(0, len(h), 8)} for h in (marks[1], marks[2]))
    assert fingerprints.likeness(marks[1], marks[2]) == pytest.approx(len(x & y) / len(x | y))


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    """A folder with documents (copies, near copies, toxic ones, null and repeated ids, a clashing column) and labels."""
    rnd = random.Random(12)
    words = [f"w{k}" for k in range(900)]
    docs, labels = [], []
    for i in range(260):
        t = [rnd.choice(words) for _ in range(rnd.randint(30, 90))]
        toxic = i % 5 == 0
        for _ in range(4 * toxic):
            t[rnd.randrange(len(t))] = rnd.choice(["idiot", "moron", "scum"])
        docs.append([i, " ".join(t), f"s{i % 4}" if i % 11 else None])
        labels.append((i, int(toxic)))
    for i in range(260, 330):
        j = rnd.randrange(200)
        t = docs[j][1].split()
        if i % 2:
            t[rnd.randrange(len(t))] = "edit"  # five shingles of at least 26 differ
        docs.append([i, ("  " if i % 3 else " ").join(t), "s1"])
    docs += [[330, None, "s0"], [331, "", "s0"], [None, "clean text without an id", "s2"], [None, docs[1][1], "s2"], [7, "another clean text of the same id", "s2"], [7, docs[7][1], "s3"], [332, "long " * 40_000 + "end", "s0"]]
    path = str(tmp_path_factory.mktemp("corpus"))
    rows = [(i, t, "en", s, len(t or ""), f"h{k}") for k, (i, t, s) in enumerate(docs)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, h string").repartition(4).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


def test_pipeline_by_brute_force(spark, corpus):
    """Each stage's rows, named by the column ``h``, against plain Python on what the stage before kept; the last against the tokenizer library."""
    import corpus_pipeline as p
    import tiktoken

    docs = spark.read.parquet(f"{corpus}/documents.parquet")
    for name, stage in p.STAGES[:-1]:
        seen = {r["h"]: r for r in docs.collect()}
        made = stage(spark, docs, corpus)
        assert made.columns == docs.columns
        got = collections.Counter(r["h"] for r in made.collect())
        order = sorted(seen, key=lambda h: (seen[h]["doc_id"] is None, seen[h]["doc_id"] or 0))
        if name == "toxicity":
            bad = {h for h in seen if any(w in (seen[h]["text"] or "").split() for w in ("idiot", "moron", "scum"))}
            assert len(bad & set(got)) <= 0.05 * len(bad) and len(set(seen) - bad - set(got)) == 0 and max(got.values()) == 1
        elif name == "exact_dedup":
            groups = collections.defaultdict(list)
            for h in order:
                groups[re.sub(r"[\x20\x09-\x0D]+", " ", seen[h]["text"] or "")].append(h)
            assert sum(got.values()) == len(groups) and all(sum(got[h] for h in hs) == 1 for hs in groups.values())
            assert all(seen[h]["doc_id"] == seen[hs[0]]["doc_id"] for hs in groups.values() for h in hs if got[h])
        elif name == "near_dedup":
            root = components_of([(k, seen[h]["text"]) for k, h in enumerate(order)], 5, 80)
            assert got == collections.Counter(h for k, h in enumerate(order) if root[k][1] == k)
        else:
            key = docs.withColumn("number", F.substring("h", 2, 9).cast("long"))
            taken = {f"h{r['number']}": round(r["taken"] / r["size"]) for r in mixing.mix_sources(key, id_col="number").collect() if r["size"]}
            odd_ids = len({seen[h]["doc_id"] for h in seen}) < len(seen) or any(seen[h]["doc_id"] is None for h in seen)
            words = {h: len(WORD.findall(seen[h]["text"] or "")) for h in seen}
            sizes, took = collections.Counter(), collections.Counter()
            for h in seen:
                sizes[seen[h]["source"]] += words[h]
                took[seen[h]["source"]] += got[h] * words[h]
            names = sorted(s for s in sizes if s is not None) + [None] * (None in sizes)
            for s, want in zip(names, shares([sizes[s] for s in names], [(5.0, 2.0, 1.0)[k % 3] for k in range(len(names))])):
                assert abs(took[s] - want) <= 0.1 * want + 2 * max(words[h] for h in seen if seen[h]["source"] == s), s
            assert max(got.values()) <= 3 and (odd_ids or taken) and not any(got[h] for h in seen if not words[h])
        path = f"{corpus}/{name}"
        made.write.mode("overwrite").parquet(path)
        docs = spark.read.parquet(path)
    ranks, pattern = byte_bpe.vocabulary()
    library = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    want = collections.Counter((r["doc_id"], tuple(library.encode_ordinary(r["text"] or ""))) for r in docs.collect())
    assert collections.Counter((r["doc_id"], tuple(r["ids"])) for r in p.run(spark, corpus).collect()) == want


def test_pipeline_of_nothing(spark, tmp_path):
    import corpus_pipeline as p

    d = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    d.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([], "doc_id long, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    assert p.run(spark, str(tmp_path)).count() == 0


# ---- very long texts and clashing columns ----


def test_very_long_texts(spark):
    """A text of some megabytes beside short ones, through every operator of documents."""
    rnd = random.Random(5)
    words = [f"v{k}" for k in range(5000)]
    long = " ".join(rnd.choice(words) for _ in range(450_000))
    assert len(long) > 2_000_000
    rows = [(0, long), (1, "short"), (2, long + " more"), (3, None), (4, long)]
    d = spark.createDataFrame([(i, t, "s", 1) for i, t in rows], "doc_id long, text string, source string, f int").repartition(2)
    assert {r["doc_id"]: r["size"] for r in mixing.mix_sources(d).collect()} == {i: len((t or "").split()) for i, t in rows}
    got = {r["doc_id"]: r for r in fingerprints.with_next(d).collect()}
    assert got[0]["fingerprint"] == got[4]["fingerprint"] and got[0]["n_chars"] == len(long) and got[0]["edited_sha256"] == hashlib.sha256((long[: len(long) - len(long) // 4] + "short").encode()).hexdigest()
    assert {r["doc_id"]: r["component_id"] for r in near_dedup.near_groups(d).collect()} == {0: 0, 1: 1, 2: 0, 3: 3, 4: 0}
    assert {r["doc_id"]: r["keep_id"] for r in exact_dedup.exact_groups(d).collect()} == {0: 0, 1: 1, 2: 2, 3: 3, 4: 0}
    assert toxicity.toxicity(d, spark.createDataFrame([(1, 0)], "doc_id long, toxic int")).count() == 5
    import tiktoken

    ranks, pattern = byte_bpe.vocabulary()
    library = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    for r in byte_bpe.token_digests(d).collect():
        ids = library.encode_ordinary(rows[r["doc_id"]][1] or "")
        assert r["n_tokens"] == len(ids) and r["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
    left = {r["doc_id"]: (r["n_bytes"], r["n_removed"]) for r in repeats.remove_repeats(d, repeats.digest, "n_bytes long, n_removed long, n_spans long, kept_sha256 string").collect()}
    assert left[0] == left[4] == (len(long), len(long)) and left[2] == (len(long) + 5, len(long)) and left[1] == (5, 0)
    assert {r["verdict"] for r in url_filter.judge_urls(d.select(F.col("doc_id").alias("page_id"), F.concat(F.lit("http://x.com/"), "text").alias("url")), spark.createDataFrame([("com", "/", "block")], "host string, path string, verdict string")).collect()} == {"block", "allow"}


def test_clashing_columns(spark, odd):
    """Columns named like the operators' own change nothing."""
    bare = odd.select("doc_id", "text")
    names = ["h", "seg", "th", "at", "off", "len", "s", "r", "bytes", "c", "d", "id"]
    more = odd.drop("id").select("*", *(F.lit(k).alias(n) for k, n in enumerate(names)))
    cut_ = lambda d: sorted(map(tuple, repeats.remove_repeats(d, repeats.digest, "n_bytes long, n_removed long, n_spans long, kept_sha256 string").collect()), key=str)
    assert cut_(bare) == cut_(more)
    rules = spark.createDataFrame([("com", "/", "block", 1)], "host string, path string, verdict string, key int")
    urls = spark.createDataFrame([(1, "http://a.com/x"), (2, None)], "page_id long, url string")
    clash = urls.select("*", *(F.lit(k).alias(n) for k, n in enumerate(["host", "path", "rule", "verdict", "key", "low", "high", "id"])))
    assert sorted(map(tuple, url_filter.judge_urls(urls, rules).select("page_id", "host", "path", "rule", "verdict").collect())) == sorted(map(tuple, url_filter.judge_urls(clash, rules).select("page_id", "host", "path", "rule", "verdict").collect()))


def test_many_templates_are_joined(spark, odd):
    """Templates as tables report what templates as literals do."""
    rnd = random.Random(9)
    words = [f"t{k}" for k in range(60)]
    more = {f"made-{k}": " ".join(rnd.choice(words) for _ in range(rnd.randint(5, 60))) for k in range(30)} | licenses.TEMPLATES
    names = sorted(more)
    rows = [(k, " ".join([*(rnd.choice(words) for _ in range(20)), more[rnd.choice(names)], *(rnd.choice(words) for _ in range(20)), more[rnd.choice(names)]])) for k in range(150)]
    rows += [(500, None), (501, "few"), (None, more[names[0]]), (None, more[names[0]]), (7, more[names[1]])]
    for d in (frame(spark, rows), odd):
        one, two = (sorted(map(tuple, licenses.scan(d, more, literals=n).collect()), key=str) for n in (100, 0))
        assert one == two and len(one) == d.count()
    assert sum(bool(r["licenses"]) for r in licenses.scan(frame(spark, rows), more, literals=0).collect()) >= 150


def test_slices_are_bounded():
    from trajagg.llm.common import sliced

    b = pa.RecordBatch.from_arrays([pa.array(range(10)), pa.array(["x"] * 5 + ["y" * 3_000_000] * 5)], ["a", "b"])
    parts = list(sliced([b, b.slice(0, 0)], 4))
    assert [p.num_rows for p in parts] == [4, 2, 1, 1, 1, 1, 0] and pa.concat_arrays([p.column(0) for p in parts]).to_pylist() == list(range(10))


def test_the_drivers_native_memory_goes_back(spark):
    """What the JVM has freed outside its heap is the system's again after tidy_driver (in a middle of the C library's blocks it would stay)."""
    jvm, pid = spark._jvm, spark._jvm.java.lang.ProcessHandle.current().pid()

    def settled():
        for _ in range(2):
            gc.collect()
            jvm.System.gc()
            time.sleep(0.5)
        return int(re.search(r"\nPss_Anon:\s+(\d+)", Path(f"/proc/{pid}/smaps_rollup").read_text())[1]) >> 10

    common.tidy_driver(spark)
    held = [jvm.java.nio.ByteBuffer.allocateDirect(1 << 16) for _ in range(2_000)]  # 125 MB
    full = settled()
    del held[:-1]  # the last stays above the others
    freed = settled()
    common.tidy_driver(spark)
    left = settled()
    assert full - left > 80, (full, freed, left)
