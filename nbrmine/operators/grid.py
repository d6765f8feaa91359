"""A regular grid, and the hashing of points with replicas within a distance."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import check_distance

#: Widens distances so that rounding never loses a replica; a cell side is at least 2 distances and this.
PAD = 1e-9
#: Cell sides in distances: a wide cell has few replicas, a narrow one few candidates. What one candidate costs, in
#: copies of an object that are shuffled and sorted.
WIDE, SIDES, CANDIDATE = 8.0, (8.0, 4.0, 2.0), 0.2
#: Objects of a cell that one task mines; cells that are dealt over several tasks at most (the heaviest ones).
HEAVY, HEAVY_CELLS = 20_000, 10_000
#: Objects of a cell that one task searches for cliques, which takes far longer than reading them; tasks of a cell beyond which HEAVY holds.
SEARCHED, SHARERS = 500, 16


@dataclass(frozen=True)
class GridSpec:
    """Half-open cells of one side length; cell (0, 0) starts at the origin."""

    side: float

    def cell(self, v: Column) -> Column:
        return F.floor(v / F.lit(float(self.side)))


def least_side(eps: float) -> float:
    return 2 * eps * (1 + 2 * PAD)


@dataclass(frozen=True)
class Layout:
    """A grid, the objects of its densest and of its middle cell, and the cells (cx, cy, parts) that several tasks share."""

    spec: GridSpec
    densest: int = 0
    middle: float = 0.0
    heavy: tuple[tuple[int, int, int], ...] = ()

    @property
    def keys(self) -> list[str]:
        return ["cx", "cy", "part"] if self.heavy else ["cx", "cy"]

    def _parts(self, cells: DataFrame) -> DataFrame:
        spark = cells.sparkSession
        shared = spark.createDataFrame(list(self.heavy), "hx long, hy long, parts int")  # at most HEAVY_CELLS rows
        met = cells.join(F.broadcast(shared), (F.col("cx") == F.col("hx")) & (F.col("cy") == F.col("hy")), "left")
        return met.withColumn("parts", F.coalesce("parts", F.lit(1))).drop("hx", "hy")

    def for_search(self, points: DataFrame) -> Layout:
        """The layout with cells of more than SEARCHED objects shared, for work that grows with the candidates of an object."""
        return self.sharing(home(points, self.spec))

    def sharing(self, cells: DataFrame) -> Layout:
        """The same for objects whose cells are known."""
        cells = cells.groupBy("cx", "cy").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > SEARCHED)
        rows = cells.orderBy(F.desc("n"), "cx", "cy").limit(HEAVY_CELLS).collect()
        return replace(self, heavy=tuple((r.cx, r.cy, min(-(-r.n // SEARCHED), max(SHARERS, -(-r.n // HEAVY)))) for r in rows))

    def centres(self, cells: DataFrame, oid: str, fid: str) -> DataFrame:
        """Adds the part of its cell in which an object is mined."""
        if not self.heavy:
            return cells
        return self._parts(cells).withColumn("part", F.pmod(F.xxhash64(oid, fid), F.col("parts")).cast("int")).drop("parts")

    def neighbours(self, cells: DataFrame) -> DataFrame:
        """Each row in all parts of its cell."""
        if not self.heavy:
            return cells
        return self._parts(cells).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")

    def sorted_cells(self, hashed: DataFrame, *by: str | Column) -> DataFrame:
        """The rows of a cell, or of its part, together in one task and sorted. The partitions' number is given, so that they
        are not merged by their bytes: what a task costs are the comparisons."""
        n = int(hashed.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        return hashed.repartition(n, *self.keys).sortWithinPartitions(*self.keys, *by)

    def dealt(self, hashed: DataFrame) -> DataFrame:
        """Hashed points in all parts of their cells; home in one part only."""
        if not self.heavy:
            return hashed
        own = F.pmod(F.xxhash64("oid", "fid"), F.col("parts")).cast("int")
        out = self._parts(hashed).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
        return out.withColumn("is_home", F.col("is_home") & (F.col("part") == own)).drop("parts")


def _best_side(density: float, eps: float, widest: float) -> float:
    """The side, of at most ``widest`` distances, at which an object's copies and the candidates of a centre cost least together, at some density."""

    def cost(w: float) -> float:
        return 1 + 4 / w + 3.141592653589793 / w**2 + CANDIDATE * density * (eps * (w + 2)) ** 2

    return max(least_side(eps), min((w for w in SIDES if w <= widest * (1 + PAD)), key=cost, default=2.0) * eps)


def layout(points: DataFrame, eps: float, *, mem_rows: int = 200_000, wide: float = WIDE, spec: GridSpec | None = None) -> Layout:
    """The cheapest grid whose densest cell keeps within ``mem_rows`` rows, but at least two distances wide.

    The histogram of the cells is made in Spark (one aggregate for each side that is tried); only its extremes and the
    heaviest cells go to the driver. Cells of more than HEAVY objects are mined by several tasks. All this is a matter
    of cost alone; no result depends on it.
    """
    check_distance(eps)
    sides = [spec] if spec else [GridSpec(s) for s in dict.fromkeys((max(wide * eps, least_side(eps)), least_side(eps)))] if eps > 0 else [_side_of_extent(points, mem_rows)]
    for s in sides:
        cells = home(points, s).groupBy("cx", "cy").agg(F.count(F.lit(1)).alias("n"))
        r = cells.agg(F.max("n").alias("most"), F.percentile_approx("n", 0.5).alias("middle"), *(f(c).alias(f"{k}{c}") for c in ("cx", "cy") for k, f in (("lo", F.min), ("hi", F.max)))).first()
        if r.most is None:
            return Layout(s)
        if r.most <= mem_rows:
            break
    far = max(abs(v) for v in (r.locx, r.hicx, r.locy, r.hicy))
    if spec is None and far > 1e12:  # cells too fine for the coordinates' precision
        return layout(points, eps, mem_rows=mem_rows, spec=GridSpec(s.side * far / 1e12))
    if spec is None and eps > 0 and r.most <= HEAVY:  # the middle cell tells how dense the map is
        best = _best_side(float(r.middle) / s.side**2, eps, s.side / eps)
        if best < s.side:
            share = (best / s.side) ** 2
            return Layout(GridSpec(best), max(1, round(r.most * share)), float(r.middle) * share)
    heavy = ()
    if r.most > HEAVY:
        rows = cells.where(F.col("n") > HEAVY).orderBy(F.desc("n"), "cx", "cy").limit(HEAVY_CELLS).collect()
        heavy = tuple((x.cx, x.cy, -(-x.n // HEAVY)) for x in rows)
    return Layout(s, r.most, float(r.middle), heavy)


def _side_of_extent(points: DataFrame, mem_rows: int) -> GridSpec:
    """A side for the distance 0, by which only equal places meet."""
    r = points.agg(F.count(F.lit(1)).alias("n"), *(f(c).alias(f"{k}{c}") for c in "xy" for k, f in (("lo", F.min), ("hi", F.max)))).first()
    if not r.n:
        return GridSpec(1.0)
    w, h = float(r.hix - r.lox), float(r.hiy - r.loy)
    fits = (mem_rows * max(w, 1e-300) * max(h, 1e-300) / r.n) ** 0.5
    return GridSpec(max(min(fits, max(w, h, 1.0) / 64), 1e-12 * max(abs(float(v)) for v in (r.lox, r.hix, r.loy, r.hiy, 1.0))))


def choose_side(points: DataFrame, eps: float, *, mem_rows: int = 200_000, wide: float = WIDE) -> GridSpec:
    """The grid of ``layout`` alone."""
    return layout(points, eps, mem_rows=mem_rows, wide=wide).spec


def home(points: DataFrame, spec: GridSpec) -> DataFrame:
    """Adds cx and cy, the cell that contains the object."""
    return points.withColumns({"cx": spec.cell(F.col("x")), "cy": spec.cell(F.col("y"))})


def hash_points(points: DataFrame, spec: GridSpec, eps: float, *, corner_exact: bool = True) -> DataFrame:
    """Each object in every cell that its disk meets: adds cx, cy and is_home. At most four cells if side >= 2 eps."""
    if spec.side < 2 * eps:
        raise ValueError("a cell must be at least two distances wide")
    reach = F.lit(float(eps) * (1 + PAD))
    span = lambda c: F.sequence(spec.cell(F.col(c) - reach), spec.cell(F.col(c) + reach))
    out = points.withColumn("cx", F.explode(span("x"))).withColumn("cy", F.explode(span("y")))
    out = out.withColumn("is_home", (F.col("cx") == spec.cell(F.col("x"))) & (F.col("cy") == spec.cell(F.col("y"))))
    if not corner_exact:
        return out
    side = F.lit(float(spec.side))
    gap = lambda c, k: F.greatest(F.lit(0.0), F.col(k) * side - F.col(c), F.col(c) - (F.col(k) + 1) * side)
    dx, dy = gap("x", "cx"), gap("y", "cy")
    return out.where(F.col("is_home") | (dx * dx + dy * dy <= reach * reach))
