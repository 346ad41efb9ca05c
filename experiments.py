"""The experiments on the given tables: build times and quality by R, single-process builds, tile jobs by reducers and size, pictures.

python experiments.py builds|packed|tiles|pictures [sf_dir] [folder]   prints one JSON row a setting.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geobulk.operators import insertion, metrics, packed, partitioner, raster, sampling
from geobulk.plans.catalog import coded
from geobulk.sources import views
from geobulk.streaming.streams import scratch

#: Entries of a node at most and at least.
CAPACITY, LEAST = 100, 40


def say(**row) -> None:
    print(json.dumps(row), flush=True)


def square_miles(boxes: DataFrame) -> float:
    """Sum of the areas of the top-level boxes on the sphere, by the state-sized box that the grid stands for."""
    at = lambda lat, lon: views.lat_lon(boxes.select("f", F.col(lon).alias("x"), F.col(lat).alias("y")))
    lower, upper = at("ymin", "xmin").select("f", F.col("lat").alias("lat_lo"), F.col("lon").alias("lon_lo")), at("ymax", "xmax").select("f", F.col("lat").alias("lat_hi"), F.col("lon").alias("lon_hi"))
    return round(metrics.square_miles(lower.join(upper, "f")).agg(F.sum("sqmi")).first()[0] or 0.0, 1)


def top_of(nodes: DataFrame) -> DataFrame:
    """The children of a single tree's root."""
    level = nodes.agg(F.max("level")).first()[0]
    return nodes.where(F.col("level") == level - 1).withColumn("f", F.col("node_id"))


def builds(spark: SparkSession, d: str, builder: str = "insertion") -> None:
    """Seconds of both rounds (map, reduce) and quality for R = 2..64 and the single-process build, by the same builder on both sides."""
    for view, rs in (("lineitem", (2, 4, 8, 16, 32, 64)), ("events", (4, 8, 16, 32, 64))):
        points = coded(spark, d, view)
        before = None
        for r in [*rs, "SP"]:
            timer = metrics.PhaseTimer(spark)
            parts = 1 if r == "SP" else r
            with timer("p1"):
                f = partitioner.fit_splitters(sampling.sample_hash(points).select("z", "oid"), parts)
            assigned = f.assign(points)
            with timer("p2"):
                index = insertion.build_insertion(assigned, parts, CAPACITY, LEAST, "linear") if builder == "insertion" else packed.build_packed(assigned, CAPACITY, f)
                nodes = index.nodes.persist()
                nodes.count()
            with timer("p3"):
                whole = nodes if r == "SP" else packed.consolidate(nodes, CAPACITY, parts)
                shape = whole.transform(metrics.shape).first()
            boxes = top_of(nodes) if r == "SP" else packed.subtree_roots(nodes).withColumn("f", F.col("part"))
            quality, even = metrics.area_overlap(boxes).first(), metrics.balance(assigned, parts).first()
            rounds = {f"round{k}_{what}": round(v, 2) for k, phase in ((1, "p1"), (2, "p2")) for what, v in zip(("map", "reduce"), timer.map_reduce(phase), strict=True)}
            total = sum(timer.seconds.values())
            say(
                view=view, r=r, builder=builder, **{k: round(v, 2) for k, v in timer.seconds.items()}, **rounds, total=round(total, 2), gain=None if before is None or r == "SP" else round(100 * (1 - total / before), 1),
                objects_per_s=round(even["total"] / total), mean=even["total"] // parts, stdev=even["stdev"], nodes=shape["n_nodes"], levels=shape["subtree_levels"], area=round(int(quality["area"] or 0) / 2**32, 3), overlap=round(int(quality["overlap"]) / 2**32, 3), sq_mi=square_miles(boxes),
            )
            before = total
            nodes.unpersist()
            index.release()


def tiles(spark: SparkSession, d: str) -> None:
    """The tile job (decode, test, code; then merge by file, one output a file) with 4 to 512 reducers, then with growing data."""

    def job(where: str, reducers: int) -> dict:
        timer = metrics.PhaseTimer(spark)
        with timer("map"):
            quality = raster.tile_quality(views.tiles(spark, where, "documents"), 98, 114)
            path = scratch(spark, "tile-map")
            quality.write.parquet(path)
        out = scratch(spark, "tile-out")
        with timer("reduce"):
            runs = spark.read.parquet(path).repartition(reducers, "file").select("file", "tile", F.posexplode("rle").alias("start", "r")).select("file", "tile", "start", "r.bit", "r.len")
            raster.merge_files(runs).write.partitionBy("file").parquet(out)
        return {k: round(v, 2) for k, v in timer.seconds.items()} | {"files": spark.read.parquet(out).select("file").distinct().count()}

    job(d, 8)
    for reducers in (4, 8, 16, 32, 64, 128, 256, 512):
        say(experiment="reducers", reducers=reducers, **job(d, reducers))
    base = os.path.dirname(d.rstrip("/"))
    for sf in ("sf0.001", "sf0.01", "sf0.1"):
        say(experiment="size", sf=sf, reducers=256, **job(f"{base}/{sf}", 256))


def pictures(spark: SparkSession, d: str, folder: str) -> None:
    """Rectangles of the single-process tree and of the trees for R = 4 and 8, one level each, as SVG files."""
    points = coded(spark, d, "lineitem")
    for r in (1, 4, 8):
        f = partitioner.fit_splitters(sampling.sample_hash(points).select("z", "oid"), r)
        index = insertion.build_insertion(f.assign(points), r, CAPACITY, LEAST, "linear")
        name = f"mbrs-{'single' if r == 1 else f'r{r}'}.svg"
        say(picture=name, rectangles=metrics.plot_mbrs(index.nodes, os.path.join(folder, name), 2))
        index.release()


def main() -> None:
    what, d = (sys.argv[1:] + ["builds"])[0], (sys.argv[2:] + ["/root/testdata/sf0.1"])[0]
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    if what == "builds":
        builds(spark, d)
    elif what == "packed":
        builds(spark, d, "packed")
    elif what == "pictures":
        pictures(spark, d, (sys.argv[3:] + ["."])[0])
    else:
        tiles(spark, d)


if __name__ == "__main__":
    main()
