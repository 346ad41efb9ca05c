"""Measures of partitions and trees: balance, area, overlap, node counts, heights, dead space, locality, gains, plots."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

EARTH_MILES = 3958.76
#: Boxes up to which comparing all pairs in one broadcast is allowed where it is asked for.
PAIR_LIMIT = 5_000


def sizes(assigned: DataFrame, partitions: int) -> DataFrame:
    """(f, n) for every partition, empty ones included."""
    every = assigned.sparkSession.range(1, partitions + 1).select(F.col("id").cast("int").alias("f"))
    counted = assigned.groupBy("f").agg(F.count(F.lit(1)).alias("n"))
    return every.join(counted, "f", "left").select("f", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def balance(assigned: DataFrame, partitions: int) -> DataFrame:
    """One row: parts (non-empty), empty, total, least and most, and the population stdev over the non-empty ones."""
    return balance_by_r(assigned.groupBy(F.lit(partitions).alias("r"), "f").agg(F.count(F.lit(1)).alias("n")))


def balance_by_r(parts: DataFrame) -> DataFrame:
    """The balance row of every setting r, from the sizes (r, f, n) of its non-empty partitions."""
    got = parts.groupBy("r").agg(
        F.count(F.lit(1)).alias("parts"), F.sum("n").alias("total"), F.min("n").alias("least"), F.max("n").alias("most"), F.sum(F.col("n") * F.col("n")).alias("squares"),
    )
    spread = F.sqrt((F.col("squares") * F.col("parts") - F.col("total") * F.col("total")).cast("double")) / F.col("parts")
    return got.select("r", "parts", (F.col("r") - F.col("parts")).cast("long").alias("empty_parts"), "total", "least", "most", F.round(spread, 6).alias("stdev"), F.round(spread * F.col("parts") / F.col("total"), 6).alias("stdev_over_mean"))


def area_overlap_by_r(boxes: DataFrame) -> DataFrame:
    """r, area and overlap of the boxes (r, f, ...) of every setting."""
    areas = boxes.groupBy("r").agg(F.sum(_area(F.col("xmax"), F.col("ymax"), F.col("xmin"), F.col("ymin")).cast("decimal(38,0)")).alias("area"))
    return areas.join(overlap(boxes, by=("r",)), "r", "left").select("r", "area", F.coalesce("overlap", F.lit(0).cast("decimal(38,0)")).alias("overlap"))


def part_boxes(assigned: DataFrame) -> DataFrame:
    """The bounding rectangle of every partition: all that the top-level measures need."""
    return assigned.groupBy("f").agg(F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax"))


def _area(xmin, ymin, xmax, ymax):
    return (xmax - xmin).cast("decimal(38,0)") * (ymax - ymin).cast("decimal(38,0)")


def area(boxes: DataFrame) -> DataFrame:
    return boxes.agg(F.sum(_area(F.col("xmax"), F.col("ymax"), F.col("xmin"), F.col("ymin")).cast("decimal(38,0)")).alias("area"))


def overlap(boxes: DataFrame, key: str = "f", method: str = "grid", side: int = 4096, by: tuple[str, ...] = ()) -> DataFrame:
    """Sum of the areas of the intersections of all unordered pairs (of equal ``by`` columns, a row for each).

    'grid' joins boxes by the cells that they touch and counts a pair in the cell of the lower left corner of its intersection
    only; 'pairs' compares all pairs of a table of at most ``PAIR_LIMIT`` rows.
    """
    cols = [key, *by, "xmin", "ymin", "xmax", "ymax"]
    left, right = boxes.select(*[F.col(c).alias(f"a_{c}") for c in cols]), boxes.select(*[F.col(c).alias(f"b_{c}") for c in cols])
    lo_x, lo_y = F.greatest("a_xmin", "b_xmin"), F.greatest("a_ymin", "b_ymin")
    width, height = F.least("a_xmax", "b_xmax") - lo_x, F.least("a_ymax", "b_ymax") - lo_y
    meet = (F.col(f"a_{key}") < F.col(f"b_{key}")) & (F.col("a_xmin") < F.col("b_xmax")) & (F.col("b_xmin") < F.col("a_xmax")) & (F.col("a_ymin") < F.col("b_ymax")) & (F.col("b_ymin") < F.col("a_ymax"))
    for c in by:
        meet &= F.col(f"a_{c}") == F.col(f"b_{c}")
    if method == "pairs":
        if boxes.limit(PAIR_LIMIT + 1).count() > PAIR_LIMIT:
            raise ValueError(f"more than {PAIR_LIMIT} boxes: use the grid")
        joined = left.join(right, meet)
    elif method == "grid":
        cell = lambda c: F.floor(F.col(c) / side)

        def spread(df: DataFrame, p: str) -> DataFrame:
            gx = df.withColumn(f"{p}gx", F.explode(F.sequence(cell(f"{p}_xmin"), cell(f"{p}_xmax"))))
            return gx.withColumn(f"{p}gy", F.explode(F.sequence(cell(f"{p}_ymin"), cell(f"{p}_ymax"))))

        joined = spread(left, "a").join(spread(right, "b"), (F.col("agx") == F.col("bgx")) & (F.col("agy") == F.col("bgy")) & meet)
        joined = joined.where((F.floor(lo_x / side) == F.col("agx")) & (F.floor(lo_y / side) == F.col("agy")))
    else:
        raise ValueError("method is 'pairs' or 'grid'")
    return joined.groupBy(*[F.col(f"a_{c}").alias(c) for c in by]).agg(F.coalesce(F.sum((width.cast("decimal(38,0)") * height.cast("decimal(38,0)")).cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)")).alias("overlap"))


def area_overlap(boxes: DataFrame, key: str = "f", method: str = "grid") -> DataFrame:
    return area(boxes).crossJoin(overlap(boxes, key, method))


def level_measures(nodes: DataFrame) -> DataFrame:
    """Nodes, area and overlap of every level of the small trees."""
    own = nodes.where("part > 0")
    a = _area(F.col("xmax"), F.col("ymax"), F.col("xmin"), F.col("ymin"))
    sums = own.groupBy("level").agg(F.count(F.lit(1)).alias("n_nodes"), F.sum("n_children").alias("n_children"), F.sum(a.cast("decimal(38,0)")).alias("area"))
    shared = overlap(own.withColumn("id", F.struct("part", "node_id")), "id", by=("level",))
    return sums.join(shared, "level", "left").withColumn("overlap", F.coalesce("overlap", F.lit(0).cast("decimal(38,0)")))


def shape(nodes: DataFrame) -> DataFrame:
    """Node count and both height conventions: of the small trees, and with the added levels."""
    return nodes.agg(F.count(F.lit(1)).alias("n_nodes"), F.max(F.when(F.col("part") > 0, F.col("level"))).cast("long").alias("subtree_levels"), F.max("level").cast("long").alias("total_levels"), F.sum(F.when(F.col("level") == 1, F.col("n_objects"))).alias("n_objects"))


def fill(nodes: DataFrame) -> DataFrame:
    """Objects and children a node, to set against the 63 to 66 objects a node of the published trees."""
    return nodes.where("part > 0").groupBy("level").agg(F.count(F.lit(1)).alias("n_nodes"), F.min("n_children").alias("least"), F.max("n_children").alias("most"), F.sum("n_children").alias("children"))


def square_miles(boxes: DataFrame, method: str = "spherical") -> DataFrame:
    """Area in square miles of boxes in latitude and longitude (lat_lo, lat_hi, lon_lo, lon_hi)."""
    if method == "spherical":
        one = F.lit(EARTH_MILES**2) * F.radians(F.col("lon_hi") - F.col("lon_lo")) * (F.sin(F.radians("lat_hi")) - F.sin(F.radians("lat_lo")))
    elif method == "planar":
        mile = F.lit(EARTH_MILES) * F.radians(F.lit(1.0))
        one = mile * mile * (F.col("lat_hi") - F.col("lat_lo")) * (F.col("lon_hi") - F.col("lon_lo")) * F.cos(F.radians((F.col("lat_hi") + F.col("lat_lo")) / 2))
    else:
        raise ValueError("method is 'spherical' or 'planar'")
    return boxes.withColumn("sqmi", one)


def dead_space(assigned: DataFrame, cell_bits: int = 9) -> DataFrame:
    """Cells that the partitions' rectangles cover, and how many of those hold an object of the partition."""
    cell = lambda c: F.floor(F.col(c) / (1 << cell_bits)).cast("long")
    taken = assigned.select("f", cell("x").alias("cx"), cell("y").alias("cy")).distinct().groupBy("f").agg(F.count(F.lit(1)).alias("used"))
    covered = part_boxes(assigned).select("f", ((cell("xmax") - cell("xmin") + 1) * (cell("ymax") - cell("ymin") + 1)).alias("covered"))
    return covered.join(taken, "f").agg(F.sum("covered").alias("covered"), F.sum("used").alias("used"))


def colocation(assigned: DataFrame, eps: int) -> DataFrame:
    """Pairs of objects within ``eps`` on both axes, and how many of them share a partition; a grid of that width joins them."""
    a = assigned.select(F.col("oid").alias("i"), F.col("x").alias("ax"), F.col("y").alias("ay"), F.col("f").alias("af"), F.floor(F.col("x") / eps).alias("gx"), F.floor(F.col("y") / eps).alias("gy"))
    around = F.explode(F.array(*[F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for dx in (-1, 0, 1) for dy in (-1, 0, 1)]))
    b = assigned.select(F.col("oid").alias("j"), F.col("x").alias("bx"), F.col("y").alias("by"), F.col("f").alias("bf"), around.alias("o")).withColumns({"gx": F.floor(F.col("bx") / eps) + F.col("o.dx"), "gy": F.floor(F.col("by") / eps) + F.col("o.dy")})
    close = a.join(b, ["gx", "gy"]).where((F.col("i") < F.col("j")) & (F.abs(F.col("ax") - F.col("bx")) <= eps) & (F.abs(F.col("ay") - F.col("by")) <= eps))
    return close.agg(F.count(F.lit(1)).alias("close_pairs"), F.coalesce(F.sum((F.col("af") == F.col("bf")).cast("long")), F.lit(0)).alias("same_part"))


def gains(times: DataFrame) -> DataFrame:
    """times(data, r, total) with the gain over the R before, in percent."""
    before = F.lag("total").over(Window.partitionBy("data").orderBy("r"))
    return times.select("data", "r", "total", F.round((1 - F.col("total") / before) * 100, 1).alias("gain"))


def mbr_wkt(nodes: DataFrame) -> DataFrame:
    """part, level, node_id and the rectangle as well-known text; the root is left out."""
    text = F.format_string("POLYGON((%d %d,%d %d,%d %d,%d %d,%d %d))", "xmin", "ymin", "xmax", "ymin", "xmax", "ymax", "xmin", "ymax", "xmin", "ymin")
    return nodes.where(F.col("parent_id").isNotNull()).select("part", "level", "node_id", text.alias("wkt"))


def plot_mbrs(nodes: DataFrame, path: str, level: int, most: int = 20_000, side: int = 800) -> int:
    """Write the rectangles of one level as an SVG picture; the ``most`` largest of them, as it is a picture."""
    size = (F.col("xmax") - F.col("xmin")) * (F.col("ymax") - F.col("ymin"))
    rows = nodes.where(F.col("level") == level).select("xmin", "ymin", "xmax", "ymax").orderBy(size.desc(), "xmin", "ymin", "xmax", "ymax").limit(most).collect()
    scale = side / 65536
    boxes = "".join(f'<rect x="{r[0] * scale:.1f}" y="{side - r[3] * scale:.1f}" width="{max(0.3, (r[2] - r[0]) * scale):.1f}" height="{max(0.3, (r[3] - r[1]) * scale):.1f}"/>' for r in rows)
    with open(path, "w") as out:
        out.write(f'<svg xmlns="http://www.w3.org/2000/svg" width="{side}" height="{side}"><g fill="none" stroke="#246" stroke-width="0.6">{boxes}</g></svg>')
    return len(rows)


class PhaseTimer:
    """Seconds by phase from the stages that ran under each phase's job group; nothing is run again for the timing."""

    def __init__(self, spark: SparkSession):
        self.spark, self.seconds, self.own = spark, {}, uuid.uuid4().hex[:8]  # another timer's phases may have the same names

    def __call__(self, phase: str):
        import contextlib
        import time

        @contextlib.contextmanager
        def timed():
            context, began = self.spark.sparkContext, time.perf_counter()
            context.setJobGroup(f"{phase}-{self.own}", phase)
            try:
                yield
            finally:
                context.setLocalProperty("spark.jobGroup.id", None)
                self.seconds[phase] = self.seconds.get(phase, 0.0) + time.perf_counter() - began

        return timed()

    def map_reduce(self, phase: str) -> tuple[float, float]:
        """Executor seconds of a phase's stages that read tables, and of those that read a shuffle."""
        store, seconds = self.spark.sparkContext._jsc.sc().statusStore(), [0.0, 0.0]
        for stage, _ in self.stages(phase):
            got = store.lastStageAttempt(stage)
            seconds[int(got.shuffleReadBytes() > 0)] += got.executorRunTime() / 1000
        return seconds[0], seconds[1]

    def stages(self, phase: str) -> list[tuple[int, float]]:
        """(stage, seconds of executor run time) of a phase, from the status store."""
        store = self.spark.sparkContext._jsc.sc().statusStore()
        out = []
        for job in self.spark.sparkContext.statusTracker().getJobIdsForGroup(f"{phase}-{self.own}"):
            for stage in self.spark.sparkContext.statusTracker().getJobInfo(job).stageIds:
                try:
                    out.append((stage, store.lastStageAttempt(stage).executorRunTime() / 1000))
                except Exception:  # a skipped stage has no attempt
                    continue
        return out
