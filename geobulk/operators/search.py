"""Search over a built index: window, point, count, nearest neighbours and joins. Boxes are closed on all sides."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .packed import RTreeIndex

Box = tuple[int, int, int, int]


def _meets(box: Box):
    return (F.col("xmin") <= box[2]) & (F.col("xmax") >= box[0]) & (F.col("ymin") <= box[3]) & (F.col("ymax") >= box[1])


def _inside(box: Box):
    return F.col("x").between(box[0], box[2]) & F.col("y").between(box[1], box[3])


def scan_range(points: DataFrame, box: Box) -> DataFrame:
    """The comparator: a filter over all points."""
    return points.where(_inside(box))


def hit_nodes(nodes: DataFrame, box: Box) -> DataFrame:
    """All nodes of the small trees whose rectangle meets the box: as children lie inside parents, these are the visited ones."""
    return nodes.where((F.col("part") > 0) & _meets(box))


def range_query(index: RTreeIndex, box: Box) -> DataFrame:
    """Entries inside the box. Leaves that meet it come from the node table; only their entries are read."""
    leaves = hit_nodes(index.nodes, box).where("level = 1").select("part", F.col("node_id").alias("leaf_id"))
    return index.entries.where(_inside(box)).join(leaves, ["part", "leaf_id"], "left_semi")


def point_query(index: RTreeIndex, x: int, y: int) -> DataFrame:
    return range_query(index, (x, y, x, y))


def descend(index: RTreeIndex, box: Box, top: int) -> DataFrame:
    """(level, visited) by the frontier: from the roots that meet the box down to the leaves, one join a level."""
    frontier = index.nodes.where((F.col("part") > 0) & F.col("parent_id").isNull() & _meets(box)).select("part", "level", "node_id")
    out = frontier
    for level in range(top - 1, 0, -1):
        up = out.where(F.col("level") == level + 1).select("part", F.col("node_id").alias("parent_id"))
        down = index.nodes.where((F.col("part") > 0) & (F.col("level") == level) & _meets(box)).join(up, ["part", "parent_id"], "left_semi").select("part", "level", "node_id")
        out = out.unionByName(down)
    return out.groupBy("level").agg(F.count(F.lit(1)).alias("visited"))


def range_count(index: RTreeIndex, box: Box) -> DataFrame:
    """Objects in the box: leaves that lie inside count as a whole, only those on its border are opened."""
    leaves = hit_nodes(index.nodes, box).where("level = 1")
    covered = (F.col("xmin") >= box[0]) & (F.col("xmax") <= box[2]) & (F.col("ymin") >= box[1]) & (F.col("ymax") <= box[3])
    whole = leaves.where(covered).agg(F.coalesce(F.sum("n_objects"), F.lit(0)).alias("n"))
    border = leaves.where(~covered).select("part", F.col("node_id").alias("leaf_id"))
    opened = index.entries.where(_inside(box)).join(border, ["part", "leaf_id"], "left_semi").agg(F.count(F.lit(1)).alias("n"))
    return whole.unionByName(opened).agg(F.sum("n").cast("long").alias("n"))


def _square_distance(x, y):
    return (F.col("x") - x) * (F.col("x") - x) + (F.col("y") - y) * (F.col("y") - y)


def scan_knn(points: DataFrame, x: int, y: int, k: int) -> DataFrame:
    return points.select("oid", _square_distance(F.lit(x), F.lit(y)).alias("d2")).orderBy("d2", "oid").limit(k)


def knn(index: RTreeIndex, x: int, y: int, k: int) -> DataFrame:
    """k nearest objects. The leaves nearest by least distance that hold k objects bound the answer; only leaves within it are read."""
    gap = lambda lo, hi, v: F.greatest(F.lit(0).cast("long"), F.col(lo) - v, F.lit(v) - F.col(hi))
    far = lambda lo, hi, v: F.greatest(F.abs(F.col(lo) - v), F.abs(F.col(hi) - v))
    leaves = index.nodes.where("part > 0 AND level = 1").select("part", F.col("node_id").alias("leaf_id"), "n_objects", (gap("xmin", "xmax", x) ** 2 + gap("ymin", "ymax", y) ** 2).cast("long").alias("near"), (far("xmin", "xmax", x) ** 2 + far("ymin", "ymax", y) ** 2).cast("long").alias("far"))
    # k leaves with the least farthest distance hold at least k objects (every leaf holds one).
    held, bound = 0, None
    for row in leaves.orderBy("far").limit(k).select("n_objects", "far").collect():
        held, bound = held + row[0], row[1]
        if held >= k:
            break
    open_leaves = leaves.where(F.col("near") <= F.lit(bound if bound is not None else 0)).select("part", "leaf_id")
    return index.entries.join(open_leaves, ["part", "leaf_id"], "left_semi").select("oid", _square_distance(F.lit(x), F.lit(y)).alias("d2")).orderBy("d2", "oid").limit(k)


def nearest_grid(points: DataFrame, k: int) -> tuple[DataFrame, list, int]:
    """(points without those that k others of lesser id share a place with, their least and greatest x and y, cells' width).

    No answer holds more than k points of a place; a cell holds about 2 k of what is left, were it spread evenly.
    """
    few = points.select("oid", "x", "y").withColumn("__r", F.row_number().over(Window.partitionBy("x", "y").orderBy("oid"))).where(F.col("__r") <= k).drop("__r")
    *ends, n = few.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y"), F.count(F.lit(1))).first()
    if not n:
        return few, [], 1
    wide, high = ends[1] - ends[0] + 1, ends[3] - ends[2] + 1
    return few, ends, max(1, int((wide * high * 2 * k / n) ** 0.5))


def knn_batch(queries: DataFrame, points: DataFrame, k: int, cell: int | None = None) -> DataFrame:
    """k nearest points for many queries(qid, qx, qy): (qid, rank, oid, d2), fewer where there are fewer points.

    Points are bucketed on a grid, by default of cells that hold a few of them. The cells around a query give a distance within which k points lie; queries without k points
    around are tried again on a grid eight times as wide, until a cell holds all points. Every query is then joined with all
    cells of its grid within that distance, at most seven by seven, so the answer is exact wherever the points lie.
    """
    d2 = ((F.col("x") - F.col("qx")) * (F.col("x") - F.col("qx")) + (F.col("y") - F.col("qy")) * (F.col("y") - F.col("qy"))).alias("d2")
    cells = lambda lo, hi: F.explode(F.sequence(lo, hi))
    points, ends, even = nearest_grid(points, k)
    ends = [v for v in (*ends, *queries.agg(*[f(c) for c in ("qx", "qy") for f in (F.min, F.max)]).first()) if v is not None]
    extent = max(ends) - min(ends) + 1 if ends else 1
    pending, out, size = queries.select("qid", "qx", "qy"), None, cell or even
    while True:
        gp = points.select("oid", "x", "y", F.floor(F.col("x") / size).alias("gx"), F.floor(F.col("y") / size).alias("gy"))
        near = lambda q, r, size=size: q.withColumn("gx", cells(F.floor((F.col("qx") - r) / size), F.floor((F.col("qx") + r) / size))).withColumn("gy", cells(F.floor((F.col("qy") - r) / size), F.floor((F.col("qy") + r) / size)))
        around = near(pending, F.lit(size)).join(gp, ["gx", "gy"]).select("qid", "oid", d2)
        ranked = around.withColumn("r", F.row_number().over(Window.partitionBy("qid").orderBy("d2", "oid")))
        last = size >= extent  # the cells around hold every point
        bound = ranked.where(F.col("r") <= k).groupBy("qid").agg(F.count(F.lit(1)).alias("n"), F.max("d2").alias("bound"))
        bound = bound.select("qid", "bound") if last else bound.where(F.col("n") == k).select("qid", "bound")
        settled = pending.join(bound, "qid").withColumn("reach", F.greatest(F.ceil(F.sqrt("bound")), F.lit(1)).cast("long"))
        within = near(settled, F.col("reach")).join(gp, ["gx", "gy"]).select("qid", "oid", d2, "bound").where("d2 <= bound").drop("bound")
        out = within if out is None else out.unionByName(within)
        if last:
            break
        pending = pending.join(bound, "qid", "left_anti")
        if pending.isEmpty():
            break
        size *= 8
    final = out.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("d2", "oid")))
    return final.where(F.col("rank") <= k).select("qid", "rank", "oid", "d2")


def batch_search(index: RTreeIndex, boxes: DataFrame, cell: int = 4096) -> DataFrame:
    """(bid, n_leaves, n) of boxes(bid, bx0, by0, bx1, by1) on a built tree: leaves are found by the cells that they and the box touch."""
    spread = lambda df, x0, y0, x1, y1: df.withColumn("gx", F.explode(F.sequence(F.floor(F.col(x0) / cell), F.floor(F.col(x1) / cell)))).withColumn("gy", F.explode(F.sequence(F.floor(F.col(y0) / cell), F.floor(F.col(y1) / cell))))
    leaves = index.nodes.where("part > 0 AND level = 1").select("part", F.col("node_id").alias("leaf_id"), "xmin", "ymin", "xmax", "ymax")
    meet = (F.col("xmin") <= F.col("bx1")) & (F.col("bx0") <= F.col("xmax")) & (F.col("ymin") <= F.col("by1")) & (F.col("by0") <= F.col("ymax"))
    open_ = spread(leaves, "xmin", "ymin", "xmax", "ymax").join(spread(boxes, "bx0", "by0", "bx1", "by1"), ["gx", "gy"]).where(meet).select("bid", "bx0", "by0", "bx1", "by1", "part", "leaf_id").distinct()
    inside = F.col("x").between(F.col("bx0"), F.col("bx1")) & F.col("y").between(F.col("by0"), F.col("by1"))
    # A row for each visited leaf first, so that the sums are over leaves.
    by_leaf = open_.join(index.entries.select("part", "leaf_id", "x", "y"), ["part", "leaf_id"]).groupBy("bid", "part", "leaf_id").agg(F.count_if(inside).alias("n"))
    found = by_leaf.groupBy("bid").agg(F.count(F.lit(1)).alias("n_leaves"), F.sum("n").alias("n"))
    return boxes.select("bid").join(found, "bid", "left").select("bid", F.coalesce("n_leaves", F.lit(0)).cast("long").alias("n_leaves"), F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def range_join(boxes: DataFrame, points: DataFrame, cell: int = 4096) -> DataFrame:
    """(bid, oid) of the points in each of boxes(bid, bx0, by0, bx1, by1): joined by the grid cells that a box touches."""
    gp = points.select("oid", "x", "y", F.floor(F.col("x") / cell).alias("gx"), F.floor(F.col("y") / cell).alias("gy"))
    gb = boxes.withColumn("gx", F.explode(F.sequence(F.floor(F.col("bx0") / cell), F.floor(F.col("bx1") / cell)))).withColumn("gy", F.explode(F.sequence(F.floor(F.col("by0") / cell), F.floor(F.col("by1") / cell))))
    return gb.join(gp, ["gx", "gy"]).where(F.col("x").between(F.col("bx0"), F.col("bx1")) & F.col("y").between(F.col("by0"), F.col("by1"))).select("bid", "oid")


def range_sums(boxes: DataFrame, points: DataFrame) -> DataFrame:
    """(bid, n, oids) of the boxes that hold points: how many, and the sum of their ids, which many large ids take beyond 64 bits."""
    return range_join(boxes, points).groupBy("bid").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("oid").cast("decimal(20,0)")).cast("decimal(38,0)").alias("oids"))


def outside(boxes: DataFrame, points: DataFrame, cell: int = 4096) -> DataFrame:
    """The points in none of the boxes."""
    return points.join(range_join(boxes, points, cell).select("oid").distinct(), "oid", "left_anti")


def eps_join(a: DataFrame, b: DataFrame, eps: int) -> DataFrame:
    """(a_oid, b_oid) within the distance ``eps``, by a grid of that width."""
    left = a.select(F.col("oid").alias("a_oid"), F.col("x").alias("ax"), F.col("y").alias("ay"), F.floor(F.col("x") / eps).alias("gx"), F.floor(F.col("y") / eps).alias("gy"))
    steps = F.explode(F.array(*[F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for dx in (-1, 0, 1) for dy in (-1, 0, 1)]))
    right = b.select(F.col("oid").alias("b_oid"), F.col("x").alias("bx"), F.col("y").alias("by"), steps.alias("o")).withColumns({"gx": F.floor(F.col("bx") / eps) + F.col("o.dx"), "gy": F.floor(F.col("by") / eps) + F.col("o.dy")})
    d2 = (F.col("ax") - F.col("bx")) * (F.col("ax") - F.col("bx")) + (F.col("ay") - F.col("by")) * (F.col("ay") - F.col("by"))
    return left.join(right, ["gx", "gy"]).where(d2 <= eps * eps).select("a_oid", "b_oid")


def z_cover(box: Box, bits: int = 16, max_ranges: int = 16) -> list[tuple[int, int]]:
    """Closed code ranges that cover a box, at most ``max_ranges``: quadrants are opened while the budget lasts, then gaps close."""
    code = lambda x, y: sum(((x >> k & 1) << 2 * k) | ((y >> k & 1) << 2 * k + 1) for k in range(bits))
    out: list[tuple[int, int]] = []
    level = [(0, 0)]
    for b in range(bits, -1, -1):  # quadrants on the border of the box are opened level by level, while there are few
        side, border = 1 << b, []
        for x, y in level:
            if x > box[2] or y > box[3] or x + side - 1 < box[0] or y + side - 1 < box[1]:
                continue
            if b == 0 or (x >= box[0] and y >= box[1] and x + side - 1 <= box[2] and y + side - 1 <= box[3]):
                out.append((code(x, y), code(x, y) + side * side - 1))
            else:
                border.append((x, y))
        if len(out) + len(border) > 8 * max_ranges:
            out += [(code(x, y), code(x, y) + side * side - 1) for x, y in border]
            break
        half = side // 2
        level = [(x + i * half, y + j * half) for x, y in border for i in (0, 1) for j in (0, 1)]
    out.sort()
    merged: list[list[int]] = []
    for lo, hi in out:
        if merged and lo <= merged[-1][1] + 1:
            merged[-1][1] = max(hi, merged[-1][1])
        else:
            merged.append([lo, hi])
    while len(merged) > max_ranges:
        k = min(range(len(merged) - 1), key=lambda i: merged[i + 1][0] - merged[i][1])
        merged[k][1] = merged.pop(k + 1)[1]
    return [(lo, hi) for lo, hi in merged]


def z_scan(points: DataFrame, box: Box, max_ranges: int = 16) -> DataFrame:
    """Points(z, x, y) in the box, read by code ranges that a file sorted by z can skip on."""
    within = None
    for lo, hi in z_cover(box, max_ranges=max_ranges):
        one = F.col("z").between(lo, hi)
        within = one if within is None else within | one
    return points.where((within if within is not None else F.lit(False)) & _inside(box))
