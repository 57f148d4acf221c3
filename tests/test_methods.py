"""Hand fixtures and the invariants of the methods."""

import math
from itertools import product

import pytest
from pyspark.sql import functions as F
from trajagg.functions import budget
from trajagg.plans import cover, metrics, sampling, workload
from trajagg.plans.index import GridIndex, Indexed, PackedIndex, QuadTimeIndex
from trajagg.queries.fixtures import FINE, GUARDED, INDEX, PLAIN, Setting
from trajagg.sources.mappings import EVENTS, MAPPINGS, validate

LEAVES = {0: [1, 2], 1: [2, 3], 2: [3, 4, 5], 3: [5]}


class Hand:
    """Four leaves, five trajectories, attribute ten times the id; leaf i lies at x = i."""

    def __init__(self, spark, boxes=(((-0.5, 3.5)),), ranges=()):
        points = [(t, float(i), 0.0, 0, 1.0, i) for i, ts in LEAVES.items() for t in ts]
        p = spark.createDataFrame(points, "traj_id long, x double, y double, t_us long, w double, leaf_no long")
        catalog = p.groupBy("leaf_no").agg(F.count("*").alias("n_points"), F.countDistinct("traj_id").alias("n_traj"), *(f(c).alias(n) for c, a in (("x", "x"), ("y", "y"), ("t_us", "t")) for f, n in ((F.min, f"{a}_lo"), (F.max, f"{a}_hi"))))
        self.indexed = Indexed(p, catalog)
        self.maps = spark.createDataFrame([(t, {"length": 10.0 * t, "id": float(t)}) for t in range(1, 6)], "traj_id long, attrs map<string,double>")
        self.queries = cover.queries_df(spark, [cover.Query(k + 1, b, (-1, 1), (-1, 1), ranges) for k, b in enumerate(boxes)])
        self.cover = cover.covered(catalog, self.queries)
        self.n = cover.sizes(self.cover)

    def values(self):
        return sampling.leaf_values(self.indexed, self.queries, self.cover, self.maps)


def by_leaf(rows, name, qid=1):
    return [r[name] for r in sorted(rows, key=lambda r: r["leaf_no"]) if r["qid"] == qid]


def test_leaf_values_by_hand(spark):
    rows = Hand(spark).values().collect()
    assert by_leaf(rows, "f") == pytest.approx([1.5, 1, 2, 0.5])
    assert by_leaf(rows, "h") == pytest.approx([20, 25, 80, 25])
    assert sum(by_leaf(rows, "g")) == 8


def test_ranges_limit_trajectories_and_leave_k(spark):
    rows = {r["leaf_no"]: r["f"] for r in Hand(spark, ranges=(("id", 3.0, 9.0),)).values().collect()}
    assert rows.get(0, 0) == 0 and [rows[i] for i in (1, 2, 3)] == pytest.approx([0.5, 2, 0.5])


def test_estimate_by_hand(spark):
    h = Hand(spark)
    draws = spark.createDataFrame([(1, 1, 1, 0), (1, 1, 2, 2), (1, 1, 3, 2)], "qid int, rep int, t long, leaf_no long")
    e = sampling.estimates(draws, h.values(), h.n.withColumn("budget", F.lit(3).cast("long"))).first()
    assert (e["n_traj"], e["total"], e["mean"], e["leaves_read"]) == (pytest.approx(22 / 3), pytest.approx(240), pytest.approx(360 / 11), 2)


def test_all_pairs_of_draws_are_unbiased(spark):
    f = [1.5, 1, 2, 0.5]
    e = [4 / 2 * (f[a] + f[b]) for a, b in product(range(4), repeat=2)]
    assert sum(e) / 16 == 5 and sum((x - 5) ** 2 for x in e) / 16 == 2.5
    h = Hand(spark)
    signed = spark.createDataFrame([(0, "a"), (2, "a"), (1, "b"), (3, "b")], "leaf_no long, sig string")
    v = sampling.theoretical_variance(h.values(), h.cover, signed, h.n.withColumn("budget", F.lit(2).cast("long"))).first()
    assert (v["var_single"], v["var_shared"], v["gap"]) == (pytest.approx(2.5), pytest.approx(0.5), pytest.approx(2))


def test_k_is_per_query_and_shared_draws_cost_less(spark):
    h = Hand(spark, boxes=((-0.5, 2.5), (1.5, 3.5)))
    rows = h.values().collect()
    assert by_leaf(rows, "f", 1) == pytest.approx([1.5, 1, 2.5]) and by_leaf(rows, "f", 2) == pytest.approx([2.5, 0.5])
    budgets = h.n.withColumn("budget", F.when(F.col("qid") == 1, 3).otherwise(2).cast("long"))
    signed = sampling.signatures(h.cover)
    assert {r["sig"]: r["m"] for r in sampling.strata(signed).collect()} == {"1": 2, "1,2": 1, "2": 1}
    a = sampling.allocate(sampling.strata(signed), budgets)
    assert {r["sig"]: r["drawn"] for r in a.collect()} == {"1": 2, "1,2": 1, "2": 1}
    assert tuple(sampling.budget_saving(a, budgets).first())[:2] == (5, 4)


@pytest.mark.parametrize("rounding", ["ceil", "nearest", "floor"])
def test_two_query_shares(spark, rounding):
    s = spark.createDataFrame([("1", [1], 3), ("2", [2], 3), ("1,2", [1, 2], 1)], "sig string, qids array<int>, m long")
    b = spark.createDataFrame([(1, 4, 28), (2, 4, 28)], "qid int, n long, budget long")
    assert {r["sig"]: r["drawn"] for r in sampling.allocate(s, b, rounding).collect()} == {"1": 21, "2": 21, "1,2": 7}


def test_budgets():
    assert budget.required_budget(4, 3, 2.5, 0.05) == 43 and budget.tail_bound(4, 3, 43, 2.5) == pytest.approx(0.047859, abs=1e-6)
    assert budget.required_budget(100, 40, 1000, 0.05) == 30
    assert budget.error_bound(100, 40, 30, 0.05) <= 1000
    assert budget.required_budget(200, 40, 1000, 0.05) == pytest.approx(4 * budget.required_budget(100, 40, 1000, 0.05), rel=0.05)
    for bad in (dict(eps=0, alpha=0.1), dict(eps=1, alpha=0), dict(eps=1, alpha=1.5)):
        with pytest.raises(ValueError):
            budget.required_budget(10, 1, **bad)
    with pytest.raises(ValueError):
        budget.tail_bound(10, 1, 0, 1.0)


def test_draw_is_portable(spark):
    from trajagg.functions.scalars import draw

    assert spark.range(1).select(draw(7, F.col("id")).alias("u")).first()["u"] == 995994322303770437


def test_box_summary_by_hand(spark):
    e = spark.createDataFrame([(float(x),) for x in (1, 2, 3, 4, 100)], "err double")
    assert tuple(metrics.box_summary(e, []).first()) == (2, 3, 4, 1, 4, 1)


def test_mappings_are_sound(spark, sf):
    for name, (read, domain) in MAPPINGS.items():
        assert validate(read(spark, sf), domain).isEmpty(), name


def test_long_turns_keep_their_length(spark, tmp_path):
    talk = [(1, 0, "user", "x" * 70_000), (1, 1, "user", "x" * 80_000), (1, 2, "user", None)]
    spark.createDataFrame(talk, "conv_id long, turn long, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    read, domain = MAPPINGS["conversation_turns"]
    points = read(spark, str(tmp_path))
    assert sorted(r["x"] for r in points.collect()) == [0.0, 70_000.0, 80_000.0] and validate(points, domain).count() == 2


@pytest.mark.parametrize("index", [GridIndex(8, 4, 10), INDEX, QuadTimeIndex(slot_cap=300, cell_cap=60, order="time_space"), PackedIndex(3, 3, 3), PackedIndex(3, 3, 3, exact=False)])
def test_each_index_keeps_every_point_and_the_identity(spark, sf, index):
    s = Setting(spark, sf)
    i = index.build(s.points, EVENTS)
    p = i.points.cache()
    i = Indexed(p, i.catalog)
    assert p.count() == s.points.count() and i.catalog.agg(F.sum("n_points")).first()[0] == p.count()
    c = cover.covered(i.catalog, s.queries)
    v = sampling.leaf_values(i, s.queries, c, s.maps)
    truth = {r["qid"]: (r["n_traj"], r["total"]) for r in sampling.exact(i, s.queries, c, s.maps).collect()}
    for r in sampling.leaf_identity(v).collect():
        assert (r["n_traj"], r["total"]) == (pytest.approx(truth[r["qid"]][0]), pytest.approx(truth[r["qid"]][1]))
    naive = {r["qid"]: r["leaf_sum"] for r in sampling.naive_leaf_sum(i.catalog, c).collect()}
    assert all(naive[q] >= truth[q][0] for q in truth)
    p.unpersist()


def test_quad_caps(spark, sf):
    c = QuadTimeIndex(slot_cap=10_000).build(Setting(spark, sf).points, EVENTS).catalog
    assert c.filter((F.col("d") < 6) & (F.col("n_points") > 400)).isEmpty()


def test_estimates_are_unbiased_and_spread_as_theory_says(spark, sf):
    s = Setting(spark, sf)
    v, c, signed = s.values.cache(), s.cover.cache(), s.signed
    b = s.budgets.cache()
    reps = 300
    truth = {r["qid"]: r["n_traj"] for r in sampling.leaf_identity(v).collect()}
    theory = {r["qid"]: r for r in sampling.theoretical_variance(v, c, signed, b).collect()}
    a = sampling.allocate(sampling.strata(signed), b)
    runs = {
        "var_single": sampling.estimates(sampling.draw_leaves(c, b, 5, reps), v, b),
        "shared": sampling.shared_estimates(sampling.draw_strata(signed, a, 5, reps), a, v),
    }
    for name, e in runs.items():
        for r in e.groupBy("qid").agg(F.avg("n_traj").alias("m"), F.var_samp("n_traj").alias("v")).collect():
            assert abs(r["m"] - truth[r["qid"]]) <= 4 * math.sqrt(r["v"] / reps) + 1e-9
            if name == "var_single":
                assert r["v"] == pytest.approx(theory[r["qid"]][name], rel=0.35)
    assert all(t["gap"] >= -1e-9 for t in theory.values())


def test_one_query_alone_is_single_sampling_in_strata(spark, sf):
    s = Setting(spark, sf, PLAIN[:1])
    a = s.allocation.collect()
    assert len(a) == 1 and a[0]["share"] == a[0]["budget"] == a[0]["drawn"]


def test_identical_and_disjoint_queries(spark):
    h = Hand(spark, boxes=((-0.5, 3.5), (-0.5, 3.5)))
    b = h.n.withColumn("budget", F.lit(2).cast("long"))
    assert tuple(sampling.budget_saving(sampling.allocate(sampling.strata(sampling.signatures(h.cover)), b), b).first())[:2] == (4, 2)
    h = Hand(spark, boxes=((-0.5, 0.5), (1.5, 3.5)))
    b = h.n.withColumn("budget", F.lit(2).cast("long"))
    assert tuple(sampling.budget_saving(sampling.allocate(sampling.strata(sampling.signatures(h.cover)), b), b).first())[:2] == (4, 4)


def test_empty_cover(spark):
    h = Hand(spark, boxes=((50.0, 60.0),))
    b = h.n.withColumn("budget", F.lit(1).cast("long"))
    assert h.cover.isEmpty() and sampling.estimate(h.indexed, h.queries, h.cover, h.maps, b, 1).isEmpty()


def test_errors():
    with pytest.raises(ValueError):
        sampling.estimate_shared(None, None, None, None, None, 1, weights="exact", rounding="floor")
    with pytest.raises(ValueError):
        sampling.shared_estimates(None, None, None, "other")


def test_guarantee_holds_where_it_is_feasible(spark, sf):
    s = Setting(spark, sf, PLAIN[:1])
    n = s.n.first()["n"]
    delta = s.indexed.catalog.agg(F.max("n_traj")).first()[0]
    b = s.n.withColumn("budget", F.lit(40).cast("long"))
    eps = budget.error_bound(n, delta, 40, 0.05)
    got = metrics.coverage(sampling.estimates(sampling.draw_leaves(s.cover, b, 9, 100), s.values, b), s.truth, F.lit(eps)).first()
    assert got["violations"] <= 0.05


def test_errors_fall_with_the_budget(spark, sf):
    s = Setting(spark, sf, PLAIN[1:2])
    most = s.n.withColumn("budget", sampling.per_mille(F.col("n"), 256))
    e = sampling.sweep(sampling.draw_leaves(s.cover, most, 2, 60), s.values, s.n, [16, 64, 256])
    by = {r["ratio"]: r["nmse"] for r in metrics.nmse(metrics.relative_error(e, s.truth), ["ratio"]).collect()}
    assert by[16] >= by[64] - 1e-9 and by[64] >= by[256] - 1e-9


def test_workload_shapes():
    q = workload.single_queries(EVENTS, 5)
    assert all(x.x[1] - x.x[0] == pytest.approx(0.9 * 1024) for x in q) and len({x.x for x in q}) == 5
    assert [len(s) for s in workload.query_sets(EVENTS, 2)] == [3, 3]


def test_routing(spark):
    n = spark.createDataFrame([(1, 3, 1), (2, 500, 500), (3, 500, 50)], "qid int, n long, budget long")
    assert {r["qid"]: r["plan"] for r in sampling.route(n, 10).collect()} == {1: "exact", 2: "exact", 3: "sample"}


def test_answers_keep_their_guarantee(spark, sf):
    """Sampled answers lie within their query's eps, exact ones are exact, whatever the seed and wherever the index is."""
    s = Setting(spark, sf, GUARDED, mapping="order_items", index=FINE)
    truth = {r["qid"]: r["n_traj"] for r in s.truth.collect()}
    wanted = {q.qid: q.eps for q in GUARDED}
    for seed, where in ((1, s.indexed), (2, s.indexed), (2, s.loose)):
        got = {r["qid"]: r for r in sampling.answer(where, s.queries, s.cover, s.maps, seed).collect()}
        assert set(got) == set(wanted) and {got[1]["plan"], got[2]["plan"]} == {"sample"} and got[3]["plan"] == "exact"
        for q, r in got.items():
            assert abs(r["n_traj"] - truth.get(q, 0)) <= (wanted[q] if r["plan"] == "sample" else 1e-9)
        assert got[1]["budget"] < got[1]["n"]
    one = {r["qid"]: r["n_traj"] for r in sampling.answer(s.loose, s.queries, s.cover, s.maps, 2).collect()}
    assert one == pytest.approx({q: r["n_traj"] for q, r in got.items()})
