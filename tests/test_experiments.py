"""The experiments behave as reported: errors fall with the budget, sharing draws saves, the guarantee holds."""

from pyspark.sql import functions as F
from trajagg.plans import metrics, sampling, workload
from trajagg.plans.experiments import Experiment


def test_single_and_shared(spark, sf):
    e = Experiment(spark, sf, "user_events", 1, doublings=1).stored()
    errors = e.single_accuracy(2, 20)
    by = {r["ratio"]: r["m"] for r in metrics.nmse(errors, ["ratio"]).groupBy("ratio").agg(F.avg("nmse").alias("m")).collect()}
    assert by[256] <= by[64] + 1e-9 and by[64] <= by[1] + 1e-9 and len(by) == 9
    q, c, n = e.parts(workload.query_sets(e.domain, 1)[0])
    b = n.withColumn("budget", sampling.per_mille(F.col("n"), 256))
    s = sampling.budget_saving(sampling.allocate(sampling.strata(sampling.signatures(c)), b), b).first()
    assert s["ssls_draws"] < s["isls_draws"]
    assert set(e.shared_times()) == {"exhaustive", "independent_16", "shared_16"} and "single_16" in e.single_times((16,))
    cost = e.search_costs((16,))
    assert cost["exhaustive"]["points"]["rows"] > cost["single_16"]["members"]["rows"] > 0
    shared = e.shared_accuracy(1, 10)
    assert shared.groupBy("method", "ratio", "place").count().count() == 2 * 9 * 3
    e.discard()


def test_search_for_leaves(spark, sf):
    from trajagg.plans.index import QuadTimeIndex
    from trajagg.sources.mappings import EVENTS, user_events

    points = user_events(spark, sf)
    for target in (10, 60):
        count = QuadTimeIndex().with_leaves(points, EVENTS, target).build(points, EVENTS).catalog.count()
        assert abs(count - target) <= max(2, 0.2 * target)


def test_guarantee(spark, sf):
    g = Experiment(spark, sf, "order_items", 0).guarantee(0.25, 0.05, 60)
    assert g["missed"] <= g["alpha"]


def test_granularities_are_computed_one_by_one(spark, sf):
    """The query's plan joins nothing any more: each granularity was computed by itself, and the session's settings are as before."""
    from trajagg.queries.catalogue import QUERIES

    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    made = QUERIES["nmse_by_granularity"](spark, sf)
    assert "Join" not in made._jdf.queryExecution().optimizedPlan().toString() and made.count() == 3 * 3 * 9
    assert spark.conf.get("spark.sql.autoBroadcastJoinThreshold") == before
