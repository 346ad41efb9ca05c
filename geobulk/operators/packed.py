"""Packed small trees: curve-packed and tile-packed leaves, upper levels by grouping, and the levels above the partitions.

Trees are tables. Nodes: part, level (1 = leaves), node_id (from 0 inside part and level), parent_id (null for a part's root),
xmin, ymin, xmax, ymax, n_children, n_objects. Entries: part, leaf_id, slot, oid, x, y, z.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .partitioner import Partitioner, shuffle_by_f

NODE = ("part", "level", "node_id", "parent_id", "xmin", "ymin", "xmax", "ymax", "n_children", "n_objects")


def levels_of(objects: int, capacity: int) -> int:
    """Node levels of a packed tree over that many objects."""
    levels, nodes = 1, -(-objects // capacity)
    while nodes > 1:
        levels, nodes = levels + 1, -(-nodes // capacity)
    return levels


def curve_entries(points: DataFrame, capacity: int, key: str = "f") -> DataFrame:
    """Entries of curve-packed leaves from points(f, z, oid, x, y): one sort inside each partition, told apart by ``key``."""
    own = Window.partitionBy(key)
    at = F.row_number().over(own.orderBy("z", "oid", "x", "y")) - 1
    placed = points.withColumn("__at", at).withColumn("__n", F.count(F.lit(1)).over(own))
    return placed.select(F.col("f").alias("part"), F.floor(F.col("__at") / capacity).cast("long").alias("leaf_id"), (F.col("__at") % capacity).cast("int").alias("slot"), "oid", "x", "y", "z", F.col("__n").alias("part_n"))


def tile_entries(points: DataFrame, capacity: int, key: str = "f") -> DataFrame:
    """Entries of tile-packed leaves: slabs by x, inside a slab runs by y."""
    own = Window.partitionBy(key)
    a = points.withColumn("__n", F.count(F.lit(1)).over(own)).withColumn("__at", F.row_number().over(own.orderBy("x", "oid", "y")) - 1)
    slabs = F.ceil(F.sqrt(F.ceil(F.col("__n") / capacity)))
    b = a.withColumn("__slab", F.floor(F.col("__at") / (slabs * capacity)).cast("long")).withColumn("__width", slabs)
    within = F.row_number().over(Window.partitionBy(key, "__slab").orderBy("y", "oid", "x")) - 1
    c = b.withColumn("__in", within)
    # Every slab but the last is full, so its leaves are as many as the slabs.
    leaf = F.col("__slab") * F.col("__width") + F.floor(F.col("__in") / capacity)
    return c.select(F.col("f").alias("part"), leaf.cast("long").alias("leaf_id"), (F.col("__in") % capacity).cast("int").alias("slot"), "oid", "x", "y", "z", F.col("__n").alias("part_n"))


def _mbr() -> list:
    return [F.min("xmin").alias("xmin"), F.min("ymin").alias("ymin"), F.max("xmax").alias("xmax"), F.max("ymax").alias("ymax")]


def leaves_of(entries: DataFrame) -> DataFrame:
    """The leaves of the small trees: part, node_id, part_n (objects of the part), rectangle, n_children, n_objects."""
    boxes = entries.select("part", F.col("leaf_id").alias("node_id"), "part_n", F.col("x").alias("xmin"), F.col("y").alias("ymin"), F.col("x").alias("xmax"), F.col("y").alias("ymax"))
    return boxes.groupBy("part", "node_id", "part_n").agg(*_mbr(), F.count(F.lit(1)).alias("n_children")).withColumn("n_objects", F.col("n_children"))


def nodes_from_leaves(leaves: DataFrame, capacity: int, most_in_part: int) -> DataFrame:
    """All nodes of the small trees: one grouped minimum and maximum a level, each from a table ``capacity`` times smaller."""
    out, grouped = None, leaves
    for level in range(1, levels_of(most_in_part, capacity) + 1):
        if level > 1:
            grouped = boxes.groupBy("part", "node_id", "part_n").agg(*_mbr(), F.count(F.lit(1)).alias("n_children"), F.sum("n_objects").alias("n_objects"))
        more = F.col("part_n") > capacity**level
        nodes = grouped.select("part", F.lit(level).alias("level"), "node_id", F.when(more, F.floor(F.col("node_id") / capacity)).cast("long").alias("parent_id"), "xmin", "ymin", "xmax", "ymax", "n_children", "n_objects")
        out = nodes if out is None else out.unionByName(nodes)
        boxes = grouped.where(more).withColumn("node_id", F.floor(F.col("node_id") / capacity).cast("long"))
    return out


def subtree_roots(nodes: DataFrame) -> DataFrame:
    return nodes.where(F.col("parent_id").isNull() & (F.col("part") > 0))


def consolidate(nodes: DataFrame, capacity: int, partitions: int) -> DataFrame:
    """``nodes`` (of small trees only) with the added levels (part 0) over the partitions' roots, in the order of the partitions.

    With at most ``capacity`` roots that is a single root; otherwise levels are added until one node is left. Their number
    follows from ``partitions``, and each level is a fraction of the one below. Roots get their place among the non-empty
    partitions as parent.
    """
    roots = nodes.where(F.col("parent_id").isNull()).withColumn("rank", F.row_number().over(Window.orderBy("part")) - 1)  # one row a partition
    base = nodes.agg(F.max("level").alias("base"))
    out, boxes = None, roots.select(F.col("rank").alias("node_id"), "xmin", "ymin", "xmax", "ymax", "n_objects")
    for step in range(1, levels_of(partitions, capacity) + 1):
        grouped = boxes.groupBy(F.floor(F.col("node_id") / capacity).cast("long").alias("node_id")).agg(*_mbr(), F.count(F.lit(1)).alias("n_children"), F.sum("n_objects").alias("n_objects"))
        last = step == levels_of(partitions, capacity)
        parent = F.lit(None).cast("long") if last else F.floor(F.col("node_id") / capacity).cast("long")
        level = grouped.crossJoin(F.broadcast(base)).select(F.lit(0).alias("part"), (F.col("base") + step).cast("int").alias("level"), "node_id", parent.alias("parent_id"), "xmin", "ymin", "xmax", "ymax", "n_children", "n_objects")
        out = level if out is None else out.unionByName(level)
        boxes = grouped
    places = roots.select("part", F.floor(F.col("rank") / capacity).cast("long").alias("up"))
    linked = nodes.join(F.broadcast(places), "part", "left").withColumn("parent_id", F.coalesce("parent_id", "up")).select(*NODE)
    return linked.unionByName(out.select(*NODE))


def pad_heights(nodes: DataFrame) -> DataFrame:
    """Small trees of equal height: shorter ones get a chain of one-child nodes above their root."""
    top = nodes.agg(F.max("level").alias("top"))
    roots = subtree_roots(nodes).join(F.broadcast(top), F.col("level") < F.col("top"))
    chain = roots.withColumn("l", F.explode(F.sequence(F.col("level") + 1, F.col("top"))))
    added = chain.select("part", F.col("l").alias("level"), F.lit(0).cast("long").alias("node_id"), F.when(F.col("l") < F.col("top"), F.lit(0).cast("long")).alias("parent_id"), "xmin", "ymin", "xmax", "ymax", F.lit(1).cast("long").alias("n_children"), "n_objects")
    highest = nodes.join(F.broadcast(top), F.lit(True))
    moved = highest.withColumn("parent_id", F.when(F.col("parent_id").isNull() & (F.col("level") < F.col("top")), F.lit(0).cast("long")).otherwise(F.col("parent_id")))
    return moved.select(*NODE).unionByName(added.select(*NODE))


@dataclass
class RTreeIndex:
    """A built index: node and entry tables, and the function that made the partitions."""

    nodes: DataFrame
    entries: DataFrame
    f: Partitioner | None
    capacity: int
    held: DataFrame | None = None

    def release(self) -> None:
        """Let go of rows that are held in the executors' storage."""
        for df in (self.held, self.nodes):
            if df is not None:
                df.unpersist()


def build_packed(assigned: DataFrame, capacity: int = 64, f: Partitioner | None = None, tiles: bool = False) -> RTreeIndex:
    """Small trees over points(f, z, oid, x, y).

    With ``f`` points are routed by their partition number, one task a partition: the one shuffle of a build, which the sorts
    inside partitions reuse. Leaves are made once and held on the executors' disks; all other levels come from them.
    """
    routed, key = (shuffle_by_f(assigned.where("f IS NOT NULL"), f.partitions), "task") if f is not None else (assigned, "f")
    entries = tile_entries(routed, capacity, key) if tiles else curve_entries(routed, capacity, key)
    leaves = leaves_of(entries).persist(StorageLevel.DISK_ONLY)
    most = leaves.agg(F.max("part_n")).first()[0]
    nodes = nodes_from_leaves(leaves, capacity, int(most or 1))
    return RTreeIndex(nodes, entries.drop("part_n"), f, capacity, leaves)


def save(index: RTreeIndex, path: str, buckets: int = 32) -> None:
    """Nodes and entries as Parquet; entries sorted along the curve inside folders of partitions, for pruning at search."""
    index.nodes.repartition(F.col("part")).sortWithinPartitions("part", "level", "node_id").write.mode("overwrite").parquet(f"{path}/nodes")
    bucket = F.pmod(F.col("part"), F.lit(buckets)).alias("bucket")
    index.entries.select("*", bucket).repartition(F.col("part")).sortWithinPartitions("part", "z", "oid").write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/entries")
    if index.f is not None:
        index.f.save(index.nodes.sparkSession, f"{path}/f")


def load(spark, path: str, capacity: int) -> RTreeIndex:
    return RTreeIndex(spark.read.parquet(f"{path}/nodes"), spark.read.parquet(f"{path}/entries").drop("bucket"), Partitioner.load(spark, f"{path}/f"), capacity)
