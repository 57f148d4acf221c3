"""The one setting that the catalogue of queries runs on, for Spark and for SQL alike."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import attributes, cover, sampling
from ..plans.cover import Query
from ..plans.index import GridIndex, Indexed, PackedIndex, QuadTimeIndex
from ..sources import mappings, store
from ..sources.mappings import DAY_US, EVENTS, ITEMS

SEED, REPS, RATIO = 7, 3, 200
MANY = 200  # repetitions of accuracy measures


def day(k: int) -> int:
    """Start of the k-th of January 2024."""
    return EVENTS.t0 + (k - 1) * DAY_US


BOXES = [((10.0, 60.0), (20.0, 80.0), (day(6), day(20))), ((0.0, 1024.0), (0.0, 128.0), (day(1), day(31))), ((40.0, 120.0), (10.0, 60.0), (day(10), day(25)))]
RANGES = [(("n_points", 60.0, 200.0), ("mean_speed", 1.0, 5.5)), (), (("total_w", 0.0, 3200.0),)]
PLAIN = [Query(k + 1, *b) for k, b in enumerate(BOXES)]
LIMITED = [Query(k + 1, *b, r) for k, (b, r) in enumerate(zip(BOXES, RANGES, strict=True))]
INDEX = QuadTimeIndex()
GRID, PACKED = GridIndex(8, 4, 10), PackedIndex(4, 4, 4)
TIMEQUAD = QuadTimeIndex(slot_cap=2000, cell_cap=120, order="time_space")
GRANULARITIES = (160, 80, 40)


#: Order trajectories in small leaves, where a guarantee needs fewer draws than leaves; the last query wants more than sampling can give.
FINE = QuadTimeIndex(8, 200, 12, DAY_US)
GUARDED = [
    Query(1, (0.0, 131072.0), (900.0, 1000.0), (ITEMS.t0, ITEMS.t1), eps=1500.0, alpha=0.05),
    Query(2, (0.0, 60000.0), (900.0, 980.0), (ITEMS.t0, ITEMS.t1), eps=1500.0, alpha=0.2),
    Query(3, (20000.0, 30000.0), (920.0, 960.0), (ITEMS.t0, ITEMS.t1), eps=5.0, alpha=0.05),
]
#: Customer trajectories, limited by the customers' segment.
SEGMENTS = QuadTimeIndex(8, 2000, 100, DAY_US)
CHOSEN = [
    Query(1, (0.0, 60000.0), (900.0, 980.0), (ITEMS.t0, ITEMS.t1), members=(("mktsegment", ("BUILDING", "MACHINERY")),)),
    Query(2, (10000.0, 131072.0), (920.0, 1000.0), (ITEMS.t0, ITEMS.t1), (("n_points", 5.0, 60.0),), (("mktsegment", ("AUTOMOBILE",)),)),
    Query(3, (0.0, 131072.0), (900.0, 1000.0), (ITEMS.t0, ITEMS.t1)),
]

_built: dict[tuple, str] = {}


class Setting:
    """Lazily built parts of the setting; nothing is computed until a query's result is."""

    def __init__(self, spark: SparkSession, sf_dir: str, queries=PLAIN, mapping: str = "user_events", index=INDEX):
        self.spark, self.sf_dir, self.specs, self.mapping, self.index = spark, sf_dir, queries, mapping, index

    @cached_property
    def points(self) -> DataFrame:
        return mappings.MAPPINGS[self.mapping][0](self.spark, self.sf_dir)

    @cached_property
    def stored(self) -> str:
        """The index and the attributes are built once for a session and table folder, and stored; queries read them."""
        key = (self.spark.sparkContext.applicationId, self.sf_dir, self.mapping, self.index)
        if key not in _built:
            path = store.scratch(self.spark, "index")
            store.write(self.index.build(self.points, mappings.MAPPINGS[self.mapping][1]), path, 64 if self.index == INDEX else 1024)
            attrs = attributes.trajectory_attributes(self.points)
            if self.mapping == "customer_items":
                segments = mappings.load(self.spark, self.sf_dir, "customer").select(F.col("c_custkey").alias("traj_id"), F.col("c_mktsegment").alias("mktsegment"))
                attrs = attrs.join(segments, "traj_id", "left")
            attrs.write.parquet(f"{path}/attrs")
            _built[key] = path
        return _built[key]

    @cached_property
    def indexed(self):
        return store.read(self.spark, self.stored)

    @cached_property
    def loose(self) -> Indexed:
        """The same tables as an index that is not known to be stored."""
        return Indexed(self.indexed.points, self.indexed.catalog, self.indexed.members)

    @cached_property
    def attrs(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.stored}/attrs")

    @cached_property
    def maps(self) -> DataFrame:
        return attributes.as_map(self.attrs)

    @cached_property
    def queries(self) -> DataFrame:
        return cover.queries_df(self.spark, self.specs)

    @cached_property
    def cover(self) -> DataFrame:
        return cover.covered(self.indexed.catalog, self.queries)

    @cached_property
    def n(self) -> DataFrame:
        return cover.sizes(self.cover)

    @cached_property
    def budgets(self) -> DataFrame:
        return self.n.withColumn("budget", sampling.per_mille(F.col("n"), RATIO))

    @cached_property
    def draws(self) -> DataFrame:
        return sampling.draw_leaves(self.cover, self.budgets, SEED, REPS)

    @cached_property
    def values(self) -> DataFrame:
        return sampling.leaf_values(self.indexed, self.queries, self.cover, self.maps)

    @cached_property
    def signed(self) -> DataFrame:
        return sampling.signatures(self.cover)

    @cached_property
    def allocation(self) -> DataFrame:
        return sampling.allocate(sampling.strata(self.signed), self.budgets)

    @cached_property
    def strata_draws(self) -> DataFrame:
        return sampling.draw_strata(self.signed, self.allocation, SEED, REPS)

    @cached_property
    def truth(self) -> DataFrame:
        return sampling.exact(self.indexed, self.queries, self.cover, self.maps)
