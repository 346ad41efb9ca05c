"""Connected components of a table of links: by alternating star contraction, or in one task where the links are few.

Links are counted first. Up to ``ONE_TASK`` of them, some tens of megabytes, are joined by union and find in one task, which
saves the rounds; beyond it the table is contracted. In the contraction every step is one grouped minimum and one join, so a node of any degree is pre-aggregated and its links can be split over
tasks; no list of neighbours is ever gathered. Steps are written to the shared folder, which cuts the lineage.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from .common import materialise

#: Links that one task may hold.
ONE_TASK = 200_000


def _large(links: DataFrame) -> DataFrame:
    """Connect the larger neighbours of every node to the least node around it."""
    both = links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy(F.col("a").alias("n")).agg(F.min("b").alias("m"))
    joined = both.where("b > a").join(least, F.col("a") == F.col("n"))
    return joined.select(F.least("m", "a").alias("a"), "b").where("a <> b").distinct()


def _small(links: DataFrame) -> DataFrame:
    """Connect every node and its smaller neighbours to the least of them. Links have a < b."""
    least = links.groupBy(F.col("b").alias("n")).agg(F.min("a").alias("m"))
    joined = links.join(least, F.col("b") == F.col("n"))
    moved = joined.select(F.col("m").alias("a"), F.col("a").alias("b")).where("a <> b")
    return moved.unionByName(least.select(F.col("m").alias("a"), F.col("n").alias("b"))).distinct()


def _in_one_task(links: DataFrame) -> DataFrame:
    kind = links.schema["a"].dataType

    def unite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        up: dict = {}

        def root(x):
            while up[x] != x:
                up[x] = up[up[x]]
                x = up[x]
            return x

        types = None
        for part in batches:
            types = part.schema.field("a").type
            for a, b in zip(part.column("a").to_pylist(), part.column("b").to_pylist(), strict=True):
                up.setdefault(a, a)
                up.setdefault(b, b)
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
        nodes = list(up)
        for i in range(0, len(nodes), 20_000):
            own = nodes[i : i + 20_000]
            yield pa.RecordBatch.from_arrays([pa.array(own, types), pa.array([root(x) for x in own], types)], ["node", "root"])

    return links.repartition(1).mapInArrow(unite, StructType([StructField("node", kind), StructField("root", kind)]))


def components(links: DataFrame, one_task: int = ONE_TASK, most_rounds: int = 40) -> DataFrame:
    """links(a, b) -> (node, root): every linked node with the least node of its component."""
    if one_task and links.count() <= one_task:
        return _in_one_task(links)
    now = links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct()
    mark = None
    for _ in range(most_rounds):
        now = materialise(_small(_large(now)), "links")
        seen = tuple(now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if seen == mark:
            break
        mark = seen
    else:
        raise RuntimeError("the components did not settle")
    roots = now.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct()
    return now.select(F.col("b").alias("node"), F.col("a").alias("root")).unionByName(roots)
