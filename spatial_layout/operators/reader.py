"""Reading a layout by region, level, attribute and timestep."""

from __future__ import annotations

import json
import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.expressions import AXES, cell_index, flat_index, in_box, meets
from ..functions.model import Box, Domain, LodSpec, level_bounds, split_domain
from . import lod

#: Files named to the planner one by one; beyond that the index is joined.
NAMED = 100_000


class Layout:
    """A published layout: its files and their index. Without its marker a layout can't be opened."""

    def __init__(self, spark: SparkSession, path: str):
        self.marker = json.loads(spark.read.text(f"{path}/published").first()[0])
        self.data = spark.read.parquet(f"{path}/data")
        self.index = spark.read.parquet(f"{path}/index")

    def total(self) -> int:
        return self.index.agg(F.sum("n")).first()[0] or 0


def files_for_box(index: DataFrame, box: Box) -> DataFrame:
    return index.where(meets(box)).select("agg_id")


def only_files(data: DataFrame, files: DataFrame, named: int = NAMED) -> DataFrame:
    """Rows of the chosen files: a partition filter while there are few, a semi join with dynamic pruning beyond."""
    few = [r[0] for r in files.select("agg_id").distinct().limit(named + 1).collect()]
    if len(few) <= named:
        return data.where(F.col("agg_id").isin(few) if few else F.lit(False))
    return data.join(files, "agg_id", "left_semi")


def read_box(layout: Layout, box: Box) -> DataFrame:
    """Particles in the box, from the files that meet it."""
    return only_files(layout.data, files_for_box(layout.index, box)).where(in_box(box))


def boxes_table(spark: SparkSession, boxes: list[Box]) -> DataFrame:
    rows = [(i, *sum(zip(b.lo, b.hi, strict=True), ())) for i, b in enumerate(boxes)]
    return spark.createDataFrame(rows, "reader_id int, " + ", ".join(f"{e}_{a} double" for a in AXES for e in ("qlo", "qhi")))


def files_for_boxes(index: DataFrame, boxes: DataFrame) -> DataFrame:
    """(reader_id, agg_id, the reader's box): boxes and files meet by x slabs, in the slab where their overlap begins."""
    lo, hi, n = index.agg(F.min("lo_x"), F.max("hi_x"), F.count("*")).first()
    slabs = max(1, math.isqrt(n))
    at = lambda c: cell_index(F.col(c), lo or 0.0, hi or 0.0, slabs)
    files = index.withColumn("slab", F.explode(F.sequence(at("lo_x"), at("hi_x"))))
    boxes = boxes.where("qlo_x <= qhi_x").withColumn("slab", F.explode(F.sequence(at("qlo_x"), at("qhi_x"))))
    test = " and ".join(f"lo_{a} <= qhi_{a} and hi_{a} >= qlo_{a}" for a in AXES)
    met = files.join(boxes, "slab").where(test).where(F.col("slab") == F.greatest(at("lo_x"), at("qlo_x")))
    return met.select("reader_id", "agg_id", *(f"{e}_{a}" for a in AXES for e in ("qlo", "qhi")))


def read_boxes(layout: Layout, boxes: DataFrame, named: int = NAMED) -> DataFrame:
    """Each reader's particles, from the files that meet a box: particles aren't exchanged.

    Up to `named` pairs of file and reader go to the planner as a partition filter and to all tasks
    as a table (under 100 bytes a pair); beyond, the index is joined with dynamic pruning.
    """
    exact = " and ".join(f"{a} between qlo_{a} and qhi_{a}" for a in AXES)
    pairs = files_for_boxes(layout.index, boxes)
    few = pairs.limit(named + 1).collect()
    if len(few) > named:
        return layout.data.join(pairs, "agg_id").where(exact)
    spark = layout.data.sparkSession
    files = sorted({r.agg_id for r in few})
    data = layout.data.where(F.col("agg_id").isin(files) if files else F.lit(False))
    for a in AXES:  # the box around all boxes, for the statistics of row groups
        if few:
            data = data.where(F.col(a).between(min(r[f"qlo_{a}"] for r in few), max(r[f"qhi_{a}"] for r in few)))
    return data.join(F.broadcast(spark.createDataFrame(few, pairs.schema)), "agg_id").where(exact)


def read_apart(layout: Layout, boxes: list[Box], indexed: bool = True) -> DataFrame:
    """Each reader's particles by a scan of its own, as independent readers do it; boxes are few and stated.

    With the index a reader opens the files that meet its box. Without one it opens all files and
    reads all rows: the test is written so that no statistics of row groups stand in for an index.
    """
    out = None
    own = {i: [] for i in range(len(boxes))}
    if indexed:
        for r in files_for_boxes(layout.index, boxes_table(layout.data.sparkSession, boxes)).collect():
            own[r.reader_id].append(r.agg_id)
    for i, box in enumerate(boxes):
        if indexed:
            part = layout.data.where(F.col("agg_id").isin(own[i]) if own[i] else F.lit(False)).where(in_box(box))
        else:
            part = layout.data
            for a, lo, hi in zip(AXES, box.lo, box.hi, strict=True):
                part = part.where((F.col(a) + F.lit(0.0)).between(F.lit(lo), F.lit(hi)))
        part = part.withColumn("reader_id", F.lit(i))
        out = part if out is None else out.unionByName(part)
    return out


def read_halo(layout: Layout, spark: SparkSession, boxes: list[Box], h: tuple[float, float, float]) -> DataFrame:
    """Boxes grown by h; is_ghost marks what lies outside the reader's own box."""
    grown = read_boxes(layout, boxes_table(spark, [b.grown(h) for b in boxes]))
    inside = " and ".join(f"{a} between qlo_{a} + {d} and qhi_{a} - {d}" for a, d in zip(AXES, h, strict=True))
    own = boxes_table(spark, boxes).select("reader_id", *(F.col(f"{e}_{a}").alias(f"o{e}_{a}") for a in AXES for e in ("qlo", "qhi")))
    inside = " and ".join(f"{a} between oqlo_{a} and oqhi_{a}" for a in AXES)
    return grown.join(F.broadcast(own), "reader_id").withColumn("is_ghost", ~F.expr(inside))


def assign_files(index: DataFrame, n: int, how: str = "contiguous") -> DataFrame:
    """Adds reader_id: files to readers in contiguous runs or in turn, in order of the partition."""
    # the order is over the index only, one row a file
    place = F.row_number().over(Window.orderBy("agg_id")) - 1
    rows = index.withColumn("place", place)
    if how == "contiguous":
        files = F.count("*").over(Window.partitionBy())
        return rows.withColumn("reader_id", F.floor(F.col("place") * n / files).cast("int")).drop("place")
    return rows.withColumn("reader_id", (F.col("place") % n).cast("int")).drop("place")


def render_boxes(spark: SparkSession, domain: Domain, n: int) -> DataFrame:
    return boxes_table(spark, split_domain(domain, n))


def read_lod(layout: Layout, spec: LodSpec, level: int, mode: str = "proportional", readers: DataFrame | None = None) -> DataFrame:
    """All particles up to a level."""
    total = layout.total()
    if mode == "global":
        return lod.read_global(layout.data, total, spec, level)
    if mode == "per_reader":
        return lod.read_per_reader(layout.data, readers if readers is not None else assign_files(layout.index, spec.readers), spec, level)
    return lod.read_proportional(layout.data, layout.index, total, spec, level)


def refine(layout: Layout, spec: LodSpec, level: int) -> DataFrame:
    """Only what the level adds to the one before."""
    return lod.read_proportional(layout.data, layout.index, layout.total(), spec, level, after=level - 1)


def read_box_lod(layout: Layout, box: Box, spec: LodSpec, level: int) -> DataFrame:
    """Box and level together: prefixes of the files that meet the box."""
    index = layout.index.where(meets(box))
    data = only_files(layout.data, index)
    return lod.read_proportional(data, index, layout.total(), spec, level).where(in_box(box))


def read_range(layout: Layout, attr: str, lo: float, hi: float) -> DataFrame:
    """Particles whose attribute lies in a range, from the files whose range meets it."""
    files = layout.index.where((F.col(f"lo_{attr}") <= hi) & (F.col(f"hi_{attr}") >= lo)).select("agg_id")
    return only_files(layout.data, files).where(F.col(attr).between(lo, hi))


def level_for_view(index: DataFrame, eye: tuple[float, float, float], scale: tuple[float, float, float], pixels: float, levels: int) -> DataFrame:
    """Level of each file from its projected area: one level less for each halving of its share of the screen.

    Axes are divided by scale; the area of a box's largest face over its squared distance, times
    pixels, is what the box covers.
    """
    centre = [(F.col(f"lo_{a}") + F.col(f"hi_{a}")) / 2 / F.lit(s) for a, s in zip(AXES, scale, strict=True)]
    side = [(F.col(f"hi_{a}") - F.col(f"lo_{a}")) / F.lit(s) for a, s in zip(AXES, scale, strict=True)]
    distance = sum((c - F.lit(e / s)) * (c - F.lit(e / s)) for c, e, s in zip(centre, eye, scale, strict=True))
    face = F.greatest(side[0] * side[1], side[1] * side[2], side[0] * side[2])
    area = F.lit(pixels) * face / F.greatest(distance, F.lit(1e-9))
    level = F.floor(F.log2(F.greatest(area, F.lit(1e-9)))) + levels - 1
    return index.withColumn("area", area).withColumn("level", F.greatest(F.least(level, F.lit(levels - 1)), F.lit(0)).cast("int"))


def rmse_by_level(df: DataFrame, cell: str, total: int, cells: int) -> DataFrame:
    """For every level the error of the density that its prefix shows (rows carry level): one pass and a running sum."""
    by = df.groupBy("level", cell).agg(F.count("*").alias("n"))
    levels = df.select("level").distinct()
    size = df.groupBy("level").agg(F.count("*").alias("m"))
    size = size.withColumn("rows", F.sum("m").over(Window.orderBy("level").rowsBetween(Window.unboundedPreceding, 0))).drop("m")
    full = df.groupBy(cell).agg(F.count("*").alias("total_n"))
    grid = full.join(levels)  # cells by levels: both bounded by the histogram
    shown = grid.join(by, ["level", cell], "left").withColumn("shown", F.sum(F.coalesce("n", F.lit(0))).over(Window.partitionBy(cell).orderBy("level").rowsBetween(Window.unboundedPreceding, 0)))
    gap = F.col("shown") / F.col("rows") - F.col("total_n") / F.lit(total)
    return (
        shown.join(size, "level")
        .groupBy("level", "rows")
        .agg(
            F.sum(F.when(F.col("shown") > 0, 1).otherwise(0)).cast("long").alias("cells_seen"),
            F.sqrt(F.sum(gap * gap) / F.lit(cells)).alias("rmse"),
            F.sum(F.abs(gap)).alias("l1"),
        )
    )


def level_for_rmse(errors: DataFrame, eps: float) -> int | None:
    """Smallest level whose error is within eps."""
    return errors.where(F.col("rmse") <= eps).agg(F.min("level")).first()[0]


def radius(total: int, shown: int, r0: float = 1.0) -> float:
    """Display radius that keeps the drawn volume when fewer particles stand for all."""
    return r0 * math.pow(total / max(shown, 1), 1 / 3)


def domain_of(layout: Layout) -> Domain:
    """The domain that the marker names, or the box around all files."""
    if "domain" in layout.marker:
        return Domain(tuple(layout.marker["domain"]["lo"]), tuple(layout.marker["domain"]["hi"]))
    r = layout.index.agg(*(f(f"{n}_{a}").alias(f"{n}_{a}") for a in AXES for n, f in (("lo", F.min), ("hi", F.max)))).first()
    return Domain(tuple(r[f"lo_{a}"] for a in AXES), tuple(r[f"hi_{a}"] for a in AXES))


def read_to_error(layout: Layout, spec: LodSpec, eps: float, bins: int = 8) -> DataFrame:
    """The shortest union of levels whose density over bins^3 cells is within eps of the whole, particles only of those levels.

    Errors of all levels come from one pass that reads coordinates and keys; what is returned is
    the prefix of the order over all files, which scans take by its bound on the key.
    """
    domain, total = domain_of(layout), layout.total()
    cell = flat_index([cell_index(F.col(a), lo, hi, bins) for a, lo, hi in zip(AXES, domain.lo, domain.hi, strict=True)], (bins, bins, bins))
    rows = lod.with_level(lod.places(layout.data.select(*AXES, "lod_key", "particle_key"), total), total, spec, "place").withColumn("cell", cell)
    level = level_for_rmse(rmse_by_level(rows, "cell", total, bins**3), eps)
    return read_lod(layout, spec, len(level_bounds(total, spec)) - 1 if level is None else level, "global")


def read_for_view(layout: Layout, spec: LodSpec, eye: tuple[float, float, float], scale: tuple[float, float, float], pixels: float) -> DataFrame:
    """Of each file the prefix that its projected area asks for: near files up to the last level, far ones less."""
    total = layout.total()
    bounds = level_bounds(total, spec)
    files = level_for_view(layout.index, eye, scale, pixels, len(bounds))
    upto = F.element_at(F.array(*map(F.lit, bounds)), F.col("level") + 1)
    return lod.read_quotas(layout.data, files.withColumn("quota", F.floor(upto * F.col("n") / F.lit(max(total, 1))).cast("long")))


def read_step_box(layout: Layout, value, box: Box) -> DataFrame:
    """Particles of one timestep in a box, from the files of that step that meet it."""
    step = layout.marker["step"]
    files = layout.index.where(F.col(step) == F.lit(value)).where(meets(box)).select("agg_id")
    return only_files(layout.data.where(F.col(step) == F.lit(value)), files).where(in_box(box))


def levels_table(spark: SparkSession, totals: list[tuple[int, LodSpec]]) -> DataFrame:
    rows = []
    for total, spec in totals:
        bounds = level_bounds(total, spec)
        rows += [(total, spec.readers, i, b - a, b) for i, (a, b) in enumerate(zip([0, *bounds], bounds, strict=False))]
    return spark.createDataFrame(rows, "total long, n_readers int, level int, size long, cumulative long")
