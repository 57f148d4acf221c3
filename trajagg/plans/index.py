"""Leaf indexes: adaptive quad-tree with time slots (either nesting order), equal grid, and sort-tile packing.

Each ``build`` gives the points their ``leaf_no`` and a catalog of leaves.  No index loops over points on the driver: the quad-tree works on a histogram of finest
cells (at most 4**depth rows for each slab), time slots on running counts of time buckets.  A leaf's number follows Z-order and time, so storage by number
is storage by place.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scalars import z_order
from ..sources.mappings import Domain


@dataclass
class Indexed:
    """Points with leaf_no, the leaf catalog, and the pair relation of trajectories and leaves."""

    points: DataFrame
    catalog: DataFrame
    pairs: DataFrame | None = None  # the pair relation, where it is stored
    path: str | None = None  # the leaf store, where these tables are read from one

    @property
    def members(self) -> DataFrame:
        return self.pairs if self.pairs is not None else self.points.select("leaf_no", "traj_id").distinct()


def dense_numbers(rows: DataFrame, block, keys: list[str], name: str) -> DataFrame:
    """0-based dense numbers of distinct rows in key order without a one-task window over them: rank inside a block, plus the count of
    the blocks before (a window over as many rows as there are blocks).  ``block`` must rise with the keys."""
    rows = rows.withColumn("__block", block)
    sizes = rows.groupBy("__block").agg(F.count("*").alias("__n"))
    before = F.coalesce(F.sum("__n").over(Window.orderBy("__block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = sizes.select(F.col("__block").alias("__b"), before.alias("__before"))
    inside = F.row_number().over(Window.partitionBy("__block").orderBy(*keys)) - 1
    return rows.withColumn("__rank", inside).join(offsets, F.col("__block") == F.col("__b")).withColumn(name, F.col("__before") + F.col("__rank")).drop("__block", "__b", "__before", "__rank")


def catalog_of(points: DataFrame, extra: list[str] | None = None) -> DataFrame:
    """Leaves with counts and tight (closed) extents."""
    box = [f(c).alias(f"{c.removesuffix('_us')}_{n}") for c in ("x", "y", "t_us") for f, n in ((F.min, "lo"), (F.max, "hi"))]
    return points.groupBy("leaf_no", *(extra or [])).agg(F.count("*").alias("n_points"), F.countDistinct("traj_id").alias("n_traj"), *box)


@dataclass(frozen=True)
class GridIndex:
    nx: int
    ny: int
    nt: int

    def build(self, points: DataFrame, d: Domain) -> Indexed:
        at = lambda v, lo, hi, n: F.least(F.lit(n - 1), F.floor((v - lo) / (hi - lo) * n)).cast("long")
        ix, iy = at(F.col("x"), d.x0, d.x1, self.nx), at(F.col("y"), d.y0, d.y1, self.ny)
        it = F.expr(f"least({self.nt - 1}, ((t_us - {d.t0}) * {self.nt}) div {d.t1 - d.t0})")
        p = points.withColumn("leaf_no", (it * self.ny + iy) * self.nx + ix)
        return Indexed(p, catalog_of(p))


def cells(points: DataFrame, d: Domain, depth: int) -> DataFrame:
    side = 1 << depth
    ix = F.least(F.lit(side - 1), F.floor((F.col("x") - d.x0) / (d.x1 - d.x0) * side).cast("long"))
    iy = F.least(F.lit(side - 1), F.floor((F.col("y") - d.y0) / (d.y1 - d.y0) * side).cast("long"))
    return points.withColumns({"ix": ix, "iy": iy})


def quad_leaves(histogram: DataFrame, depth: int, cap: int, slab: list[str]) -> DataFrame:
    """Finest cell to its quad leaf: the shallowest ancestor with at most ``cap`` points, or the cell itself.  ``histogram``: slab..., ix, iy, n."""
    above = histogram.withColumn("d", F.explode(F.sequence(F.lit(0), F.lit(depth))))
    above = above.withColumns({"px": F.expr(f"shiftright(ix, {depth} - d)"), "py": F.expr(f"shiftright(iy, {depth} - d)")})
    heavy = above.groupBy(*slab, "d", "px", "py").agg(F.sum("n").alias("total"))
    joined = above.join(heavy, [*slab, "d", "px", "py"]).filter((F.col("total") <= cap) | (F.col("d") == depth))
    best = joined.groupBy(*slab, "ix", "iy").agg(F.min("d").alias("d"))
    return best.withColumns({"px": F.expr(f"shiftright(ix, {depth} - d)"), "py": F.expr(f"shiftright(iy, {depth} - d)")})


def slots(counts: DataFrame, by: list[str], cap: int) -> DataFrame:
    """``slot`` for each time bucket: points before the bucket, in units of ``cap``; a bucket is never split.  ``counts``: by..., tb, n."""
    order = Window.partitionBy(*by).orderBy("tb") if by else Window.orderBy("tb")
    before = F.coalesce(F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return counts.withColumn("before", before).withColumn("slot", F.expr(f"before div {cap}")).drop("before", "n")


@dataclass(frozen=True)
class QuadTimeIndex:
    """depth: finest level; cell_cap: points of a quad leaf; slot_cap: points of a time slot; bucket_us: width of a time bucket."""

    depth: int = 6
    cell_cap: int = 400
    slot_cap: int = 80
    bucket_us: int = 2_531_250_000
    order: str = "space_time"

    def _placed(self, points: DataFrame, d: Domain) -> DataFrame:
        return cells(points, d, self.depth).withColumn("tb", F.expr(f"(t_us - {d.t0}) div {self.bucket_us}"))

    def _leaves(self, histogram: DataFrame) -> DataFrame:
        """``ix, iy, tb`` with the quad cell and time slot that hold them.  ``histogram``: ix, iy, tb, n."""
        def total(rows, *by):
            return rows.groupBy(*by).agg(F.sum("n").alias("n"))

        if self.order == "space_time":
            quad = histogram.join(quad_leaves(total(histogram, "ix", "iy"), self.depth, self.cell_cap, []), ["ix", "iy"])
            slot = slots(total(quad, "d", "px", "py", "tb"), ["d", "px", "py"], self.slot_cap)
            return quad.join(slot, ["d", "px", "py", "tb"])
        slot = histogram.join(slots(total(histogram, "tb"), [], self.slot_cap), ["tb"])  # a row for each time bucket
        return slot.join(quad_leaves(total(slot, "slot", "ix", "iy"), self.depth, self.cell_cap, ["slot"]), ["slot", "ix", "iy"])

    def build(self, points: DataFrame, d: Domain) -> Indexed:
        """Leaves are made and numbered on the histogram; the points are joined with it once, at the end."""
        p = self._placed(points, d)
        held = self._leaves(p.groupBy("ix", "iy", "tb").agg(F.count("*").alias("n"))).select("ix", "iy", "tb", "d", "px", "py", "slot")
        z = z_order(F.expr(f"shiftleft(px, {self.depth} - d)"), F.expr(f"shiftleft(py, {self.depth} - d)"), self.depth)
        leaves = held.select("d", "px", "py", "slot").distinct().withColumn("z", z)
        keys = ["z", "d", "slot"] if self.order == "space_time" else ["slot", "z", "d"]
        leaves = dense_numbers(leaves, F.col(keys[0]), keys, "leaf_no").drop("z")
        p = p.join(held.join(leaves, ["d", "px", "py", "slot"]), ["ix", "iy", "tb"])
        return Indexed(p, catalog_of(p, ["d", "px", "py", "slot"]))

    def with_leaves(self, points: DataFrame, d: Domain, target: int, tries: int = 12) -> QuadTimeIndex:
        """The index of this shape with nearest to ``target`` leaves: capacities are scaled together and searched by halving, each try a count on the histogram
        (made once), never on the points.  The search ends early within 2 % of the target."""
        histogram = self._placed(points, d).groupBy("ix", "iy", "tb").agg(F.count("*").alias("n")).persist()
        low, high, best = 1.0 / self.slot_cap, max(1.0, histogram.agg(F.sum("n")).first()[0] / self.slot_cap), None
        try:
            for _ in range(tries):
                scale = (low * high) ** 0.5
                one = replace(self, cell_cap=max(1, round(self.cell_cap * scale)), slot_cap=max(1, round(self.slot_cap * scale)))
                count = one._leaves(histogram).select("d", "px", "py", "slot").distinct().count()
                if best is None or abs(count - target) < abs(best[0] - target):
                    best = (count, one)
                if abs(count - target) <= 0.02 * target:
                    break
                low, high = (scale, high) if count > target else (low, scale)
        finally:
            histogram.unpersist()
        return best[1]


def _at_most(cuts: str, column: str):
    """How many of the cuts the column's value reaches."""
    return F.size(F.filter(cuts, lambda c: c <= F.col(column))).cast("long")


@dataclass(frozen=True)
class PackedIndex:
    """Sort-tile packing: slabs of x, strips of y, runs of time; exact cuts by rank (``exact``) or by approximate quantiles."""

    nx: int = 4
    ny: int = 4
    nt: int = 4
    exact: bool = True

    def build(self, points: DataFrame, d: Domain) -> Indexed:
        p = points
        for name, column, n, by in (("sx", "x", self.nx, []), ("sy", "y", self.ny, ["sx"]), ("st", "t_us", self.nt, ["sx", "sy"])):
            if self.exact:
                others = [c for c in ("x", "y", "t_us", "traj_id") if c != column]
                order = (Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))).orderBy(column, *others)
                p = p.withColumn(name, F.ntile(n).over(order).cast("long") - 1)
            else:
                cuts = p.groupBy(*by).agg(F.percentile_approx(column, F.array(*(F.lit(k / n) for k in range(1, n))), F.lit(10_000)).alias("cuts"))
                p = p.join(cuts, by) if by else p.crossJoin(F.broadcast(cuts))  # one row
                p = p.withColumn(name, _at_most("cuts", column)).drop("cuts")
        p = p.withColumn("leaf_no", (F.col("sx") * self.ny + F.col("sy")) * self.nt + F.col("st")).drop("sx", "sy", "st")
        return Indexed(p, catalog_of(p))


def node_stats(indexed: Indexed, depth: int) -> DataFrame:
    """``d, px, py, n_points, sum_w``: additive totals of every quad node of a quad index, from the root to the leaves."""
    up = indexed.points.groupBy("ix", "iy").agg(F.count("*").alias("n"), F.sum("w").alias("w"))
    up = up.withColumn("d", F.explode(F.sequence(F.lit(0), F.lit(depth))))
    return up.groupBy("d", F.expr(f"shiftright(ix, {depth} - d)").alias("px"), F.expr(f"shiftright(iy, {depth} - d)").alias("py")).agg(F.sum("n").alias("n_points"), F.sum("w").alias("sum_w"))


def record_count(nodes: DataFrame, depth: int, box: tuple[int, int, int, int]) -> DataFrame:
    """Points in a box of finest cells [ix0, ix1) x [iy0, iy1), read from the largest nodes that fit: nodes inside whose parent is not."""
    ix0, ix1, iy0, iy1 = box
    inside = lambda px, py, d: f"shiftleft({px}, {depth} - ({d})) >= {ix0} and shiftleft({px} + 1, {depth} - ({d})) <= {ix1} and shiftleft({py}, {depth} - ({d})) >= {iy0} and shiftleft({py} + 1, {depth} - ({d})) <= {iy1}"
    fit = nodes.filter(inside("px", "py", "d"))
    parent = f"d > 0 and {inside('shiftright(px, 1)', 'shiftright(py, 1)', 'd - 1')}"
    return fit.filter(f"not ({parent})").agg(F.coalesce(F.sum("n_points"), F.lit(0)).alias("n_points"), F.count("*").alias("nodes_read"))


def leaf_bound(catalog: DataFrame | None = None, page_bytes: int | None = None, record_bytes: int | None = None):
    """The most a leaf can add to a count: observed (most trajectories in a leaf) or by capacity (records of a page)."""
    if catalog is not None:
        return catalog.agg(F.max("n_traj").alias("delta"))
    return F.floor(page_bytes / record_bytes) if isinstance(page_bytes, Column) else page_bytes // record_bytes
