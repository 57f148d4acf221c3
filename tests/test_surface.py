"""Stores, files, SQL text, UDFs and streams; batch results are the truth of streams."""

import shutil

import pytest
from pyspark.sql import functions as F
from trajagg.functions import udfs
from trajagg.plans import cover, sampling
from trajagg.plans.index import Indexed, QuadTimeIndex
from trajagg.queries import surface
from trajagg.queries.fixtures import INDEX, PLAIN, Setting
from trajagg.sources import files, store
from trajagg.sources.mappings import EVENTS, load
from trajagg.streaming import streams


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


def drain(df, mode, name):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


@pytest.fixture(scope="module")
def arriving(spark, sf, tmp_path_factory):
    """Events in time order, four files."""
    folder = tmp_path_factory.mktemp("stream")
    e = load(spark, sf, "events")
    for k in range(4):
        part = e.filter(f"event_id % 1000 >= {k * 250} and event_id % 1000 < {(k + 1) * 250}")
        part.coalesce(1).write.mode("append").parquet(str(folder / "in"))
    return str(folder / "in")


def test_store_round_trip_and_pruned_read(spark, sf, tmp_path):
    i = INDEX.build(Setting(spark, sf).points, EVENTS)
    store.write(i, str(tmp_path), leaves_per_block=4)
    back = store.read(spark, str(tmp_path))
    assert rows(back.members) == rows(i.members)
    few = back.catalog.filter("leaf_no in (1, 9)").select("leaf_no", "block")
    for limit in (10, 1):  # literals, and a join
        got = store.read_leaves(spark, str(tmp_path), store.settled(few, limit))
        assert rows(got.select("leaf_no", "traj_id")) == rows(i.members.filter("leaf_no in (1, 9)"))
    got = store.read_leaves(spark, str(tmp_path), store.settled(few))
    assert rows(got.select("leaf_no", "traj_id")) == rows(i.members.filter("leaf_no in (1, 9)"))
    assert "PartitionFilters: [isnotnull(block" in got._jdf.queryExecution().toString() or "block#" in got._jdf.queryExecution().toString()


@pytest.mark.parametrize("kind", ["parquet", "csv", "json"])
def test_point_files(spark, sf, tmp_path, kind):
    p = Setting(spark, sf).points.limit(50).select("traj_id", "x", "y", "t_us", "w").cache()
    files.write_points(p, str(tmp_path / kind), kind)
    assert rows(files.read_points(spark, str(tmp_path / kind), kind)) == rows(p)


def test_sql_text_agrees_with_plans(spark, sf):
    s = Setting(spark, sf, PLAIN[:1])
    surface.register_views(s.indexed, s.attrs)
    q = PLAIN[0]
    box = dict(x_lo=q.x[0], x_hi=q.x[1], y_lo=q.y[0], y_hi=q.y[1], t_lo=q.t[0], t_hi=q.t[1])
    truth = s.truth.first()
    assert surface.answer_sql(spark, "exact", **box).first()["n_traj"] == truth["n_traj"]
    i = surface.answer_sql(spark, "identity", **box).first()
    assert (i["n_traj"], i["total"]) == (pytest.approx(truth["n_traj"]), pytest.approx(truth["total"]))
    assert surface.answer_sql(spark, "estimate", seed="1", budget=30, **box).first()["n_traj"] > 0


def test_shared_sql_text(spark, sf):
    """The text draws as the plans do (repetition 1 is part of the plans' keys, so the text's seed carries it) and is unbiased like them."""
    s = Setting(spark, sf)
    surface.register_views(s.indexed, s.attrs, s.queries)
    truth = {r["qid"]: r["n_traj"] for r in s.truth.collect()}
    sums = dict.fromkeys(truth, 0.0)
    for seed in range(12):
        got = surface.answer_sql(spark, "shared", seed=str(seed), ratio=400).collect()
        assert sorted(r["qid"] for r in got) == sorted(truth) and all(r["draws_used"] > 0 for r in got)
        for r in got:
            sums[r["qid"]] += r["n_traj"] / 12
    assert all(abs(sums[q] - truth[q]) < 0.35 * truth[q] + 1 for q in truth)


def test_reads_what_it_draws(spark, sf, tmp_path):
    """Sampling reads the blocks of its draws, the exhaustive answer all points."""
    from trajagg.plans.metrics import physical_cost

    s = Setting(spark, sf, index=QuadTimeIndex(slot_cap=5))
    store.write(Indexed(s.indexed.points, None), str(tmp_path / "s"), leaves_per_block=1)
    i, few = store.read(spark, str(tmp_path / "s")), s.n.withColumn("budget", F.lit(2).cast("long"))
    whole = physical_cost(sampling.exact(Indexed(i.points, i.catalog), s.queries, s.cover, s.maps))
    leaves = i.catalog.count()
    assert leaves > 100 and whole["points"]["files"] == leaves
    for how in (sampling.estimate, sampling.estimate_shared):
        cost = physical_cost(how(i, s.queries, s.cover, s.maps, few, 7))
        assert "points" not in cost
        assert 0 < cost["members"]["files"] <= 2 * 12  # twelve draws at most; a plan may read them twice
        assert 0 < cost["members"]["rows"] < i.members.count() / 4


def test_udfs(spark):
    udfs.register(spark)
    assert [r["rank"] for r in spark.sql("select * from expand_draws(7, '1:1', 10, 3) order by t").collect()] == [4, 5, 0]
    assert spark.sql("select haversine_miles(0d, 0d, 1d, 1d) as m").first()["m"] == pytest.approx(97.7113, abs=1e-3)
    d = spark.createDataFrame([(1.0, 10.0, 0.05), (2.0, 10.0, 0.05)], "f double, n double, alpha double")
    assert d.agg(udfs.hoeffding_half_width("f", "n", "alpha").alias("w")).first()["w"] > 0


@pytest.mark.parametrize("slide", [None, "12 hours"])
def test_windows_match_batch(spark, sf, arriving, slide):
    got = drain(streams.windowed_users(streams.timed_events(files.event_stream(spark, arriving), "40 days"), "1 day", slide), "update" if False else "complete", f"win{bool(slide)}")
    want = streams.windowed_users(streams.timed_events(load(spark, sf, "events"), None), "1 day", slide)
    assert rows(got.select("start", "n")) == rows(want.select("start", "n"))


def test_late_rows_are_dropped(spark, tmp_path):
    for k, stamps in enumerate((["2024-01-01T10:00:00", "2024-01-01T15:00:00"], ["2024-01-01T16:00:00"], ["2024-01-01T10:30:00", "2024-01-01T15:30:00"])):
        spark.createDataFrame([(k * 10 + j, t, 1, "view", 1.0, "{}") for j, t in enumerate(stamps)], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(str(tmp_path / f"in{k}"))
    folder = tmp_path / "in"
    folder.mkdir()
    for k in range(3):
        for f in (tmp_path / f"in{k}").glob("*.parquet"):
            shutil.copy(f, folder / f"{k}.parquet")
    s = streams.timed_events(files.event_stream(spark, str(folder)), "1 hour")
    out = drain(streams.windowed_users(s, "1 hour"), "append", "late")
    counted = {str(r["start"])[11:13]: r["n"] for r in out.collect()}
    assert counted.get("10") == 1  # 10:30 came when the watermark stood at 15:00


def test_session_and_dedup_streams(spark, sf, arriving):
    s = streams.timed_events(files.event_stream(spark, arriving), "40 days")
    assert drain(streams.deduplicated(s).select("event_id"), "append", "dedup").count() == load(spark, sf, "events").count()
    got = drain(streams.sessions(s), "complete", "sess")
    assert rows(got) == rows(streams.sessions(streams.timed_events(load(spark, sf, "events"), None)))


def test_stream_joins(spark, sf, arriving):
    attrs = Setting(spark, sf).attrs
    got = drain(streams.with_attributes(streams.timed_events(files.event_stream(spark, arriving)), attrs), "append", "static")
    batch = streams.timed_events(load(spark, sf, "events"), None)
    assert rows(got) == rows(streams.with_attributes(batch, attrs))
    a, b = (streams.timed_events(files.event_stream(spark, arriving), "40 days") for _ in range(2))
    got = drain(streams.view_to_purchase(a, b, "12 hours"), "append", "interval")
    assert rows(got) == rows(streams.view_to_purchase(batch, batch, "12 hours"))


def test_postings_stream(spark, sf, tmp_path):
    i = Setting(spark, sf).indexed.points.select("traj_id", "leaf_no")
    for k in range(2):
        i.filter(f"traj_id % 2 = {k} or leaf_no % 2 = {k}").coalesce(1).write.mode("append").parquet(str(tmp_path / "p"))
    s = spark.readStream.schema("traj_id long, leaf_no long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "p"))
    got = drain(streams.new_postings(s), "append", "postings_stream")
    assert rows(got) == rows(i.distinct())


def test_query_buffer(spark, sf, tmp_path):
    s = Setting(spark, sf)
    s.queries.filter("qid <= 2").coalesce(1).write.mode("append").parquet(str(tmp_path / "q"))
    s.queries.filter("qid = 3").coalesce(1).write.mode("append").parquet(str(tmp_path / "q"))
    source = spark.readStream.schema(cover.SCHEMA).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "q"))
    answers = []
    q = streams.answer_stream(source, s.indexed, s.maps, 200, 7, lambda df, _: answers.append(df.collect())).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted(r["qid"] for a in answers for r in a) == [1, 2, 3] and sorted(len(a) for a in answers) == [1, 2]


def test_append_points(spark, sf, tmp_path):
    """After new points of old and new trajectories, in leaves that had them and in leaves that had none, all answers are those of a store built anew."""
    s = Setting(spark, sf)
    path, again = str(tmp_path / "store"), str(tmp_path / "again")
    whole = s.indexed.points
    part = "traj_id % 5 = 0 and event_id_hash % 3 < 2 or leaf_no % 7 = 1"
    marked = whole.withColumn("event_id_hash", F.pmod(F.xxhash64("tie"), F.lit(3)))
    late = marked.filter(part).drop("event_id_hash")
    store.write(Indexed(marked.filter(f"not ({part})").drop("event_id_hash"), None), path)
    store.write(Indexed(whole, None), again)
    late.repartition(3).write.parquet(str(tmp_path / "new"))
    new = spark.readStream.schema(late.schema).option("maxFilesPerTrigger", 2).parquet(str(tmp_path / "new"))
    streams.append_points(new, lambda batch: batch, path).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination()
    a, b = store.read(spark, path), store.read(spark, again)
    assert late.count() and rows(a.points.select(*b.points.columns)) == rows(b.points)
    assert rows(a.catalog.select(*b.catalog.columns)) == rows(b.catalog)
    assert rows(a.members.select("leaf_no", "traj_id")) == rows(b.members.select("leaf_no", "traj_id"))
    assert rows(spark.read.parquet(f"{path}/postings")) == rows(spark.read.parquet(f"{again}/postings"))
    for how in (sampling.estimate, sampling.estimate_shared):
        one, two = (how(i, s.queries, s.cover, s.maps, s.budgets, 7).select("qid", F.round("n_traj", 6).alias("n")) for i in (a, b))
        assert rows(one) == rows(two) and one.count() == 3
    values = sampling.leaf_identity(sampling.leaf_values(a, s.queries, s.cover, s.maps))
    truth = {r["qid"]: r["n_traj"] for r in s.truth.collect()}
    assert all(abs(r["n_traj"] - truth[r["qid"]]) < 1e-6 for r in values.collect())
