"""The whole bulk load: learn f from a sample, build a small tree for each partition, join the trees."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.curves import curve
from . import insertion, metrics, packed, partitioner, sampling


@dataclass
class Loaded:
    """A bulk-loaded index: the small trees, the whole tree's nodes, and f."""

    index: packed.RTreeIndex
    whole: DataFrame
    f: partitioner.Partitioner

    def summary(self) -> DataFrame:
        """One row: nodes, levels, objects, and top-level area and overlap."""
        roots = packed.subtree_roots(self.index.nodes).withColumnRenamed("part", "f")
        return metrics.shape(self.whole).crossJoin(metrics.area_overlap(roots))

    def release(self) -> None:
        self.index.release()


def bulk_load(points: DataFrame, partitions: int, curve_name: str = "z", rate: float = 0.03, builder: str = "packed", capacity: int = 64, least: int | None = None, split: str = "linear", order: str = "input", sample: DataFrame | None = None) -> Loaded:
    """Load points(oid, x, y); rows without coordinates are left out.

    builder: 'packed' (along the curve), 'tiles' or 'insertion'. ``sample`` replaces the sample of ``rate`` of the points. The node
    table is held in the executors' storage, as joining the trees reads it more than once; ``release`` lets go of it.
    """
    own = points.where(F.col("x").isNotNull() & F.col("y").isNotNull()).withColumn("z", curve(curve_name)(F.col("x"), F.col("y")))
    drawn = sampling.sample_hash(own, rate) if sample is None else sample
    f = partitioner.fit_splitters(drawn.select("z", "oid"), partitions, curve_name=curve_name)
    assigned = f.assign(own)
    if builder in ("packed", "tiles"):
        index = packed.build_packed(assigned, capacity, f, builder == "tiles")
        index.nodes = index.nodes.persist()
    elif builder == "insertion":
        index = insertion.build_insertion(assigned, partitions, capacity, least or capacity * 2 // 5, split, order)
        index.f = f
    else:
        raise ValueError("builder is 'packed', 'tiles' or 'insertion'")
    return Loaded(index, packed.consolidate(index.nodes, capacity, partitions), f)
