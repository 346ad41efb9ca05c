"""The same methods on arriving data: fixed f, windows of rectangles and counts, tile quality on event time, joins, drift."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.partitioner import Partitioner

LATE = "1 hour"


def read_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream, with the grid coordinates of its point view."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    # A stream reads folders; the filter keeps the one table.
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir) if not _is_folder(spark, path) else spark.readStream.schema(schema).parquet(path)
    seconds = F.unix_seconds(F.col("ts").cast("timestamp")) - F.unix_seconds(F.lit("2024-01-01 00:00:00").cast("timestamp"))
    x, y = F.floor(seconds * 65536 / 2592000).cast("long"), F.least(F.lit(65535).cast("long"), F.round(F.col("value") * 100).cast("long"))
    return raw.select(F.col("event_id").alias("oid"), F.col("ts").cast("timestamp").alias("ts"), "user_id", "value", x.alias("x"), y.alias("y"))


def _is_folder(spark: SparkSession, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def assign(points: DataFrame, f: Partitioner) -> DataFrame:
    """Stateless: codes and partitions of arriving points."""
    return f.assign(f.code(points))


def _box() -> list:
    return [F.count(F.lit(1)).alias("n"), F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax")]


def tumbling_mbr(points: DataFrame, width: str = "1 day") -> DataFrame:
    return points.withWatermark("ts", LATE).groupBy(F.window("ts", width), "f").agg(*_box()).select(F.col("window.start").alias("start"), "f", "n", "xmin", "ymin", "xmax", "ymax")


def sliding_counts(points: DataFrame, width: str = "2 days", slide: str = "1 day") -> DataFrame:
    return points.withWatermark("ts", LATE).groupBy(F.window("ts", width, slide), "f").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "f", "n")


def session_tiles(points: DataFrame, gap: str = "6 hours", lo: int = 2, hi: int = 200) -> DataFrame:
    """A tile is a user's session: its pixels, bad ones among them."""
    sample = F.least(F.lit(255), F.floor("value"))
    bad = ((sample < lo) | (sample > hi)).cast("long")
    return points.withWatermark("ts", LATE).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n_pixels"), F.sum(bad).alias("n_bad")).select("user_id", F.col("session_window.start").alias("start"), "n_pixels", "n_bad")


def run_state(points: DataFrame, lo: int = 2, hi: int = 200) -> DataFrame:
    """Runs of bad and good pixels by user with the open run as state: (user_id, bit, len) of every closed run, then the open one on update."""

    def fold(key, parts, state: GroupState):
        import pandas as pd

        bit, length = state.get if state.exists else (-1, 0)
        out = []
        rows = pd.concat(list(parts)).sort_values(["ts", "oid"])
        for v in rows["value"]:
            s = min(255, int(v // 1))
            b = int(s < lo or s > hi)
            if b != bit and bit >= 0:
                out.append((key[0], bit, length))
                length = 0
            bit, length = b, length + 1
        state.update((bit, length))
        yield pd.DataFrame(out, columns=["user_id", "bit", "len"])

    return points.groupBy("user_id").applyInPandasWithState(fold, "user_id long, bit int, len int", "bit int, len int", "append", GroupStateTimeout.NoTimeout)


def deduplicated(points: DataFrame) -> DataFrame:
    """Objects that were sent again within the watermark are dropped."""
    return points.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["oid"])


def geofence(points: DataFrame, boxes: DataFrame) -> DataFrame:
    """Stream-static join: arriving points and the static rectangles (f, xmin, ...) that hold them.

    Rectangles are joined by the grid cells that they touch, so any number of them will do; few are broadcast by the engine.
    """
    cell = 4096
    spread = lambda lo, hi: F.explode(F.sequence(F.floor(F.col(lo) / cell), F.floor(F.col(hi) / cell)))
    b = boxes.select(F.col("f").alias("fence"), "xmin", "ymin", "xmax", "ymax").withColumn("gx", spread("xmin", "xmax")).withColumn("gy", spread("ymin", "ymax"))
    placed = points.withColumns({"gx": F.floor(F.col("x") / cell), "gy": F.floor(F.col("y") / cell)})
    return placed.join(b, ["gx", "gy"]).where(F.col("x").between(F.col("xmin"), F.col("xmax")) & F.col("y").between(F.col("ymin"), F.col("ymax"))).select("oid", "ts", "fence")


def interval_join(left: DataFrame, right: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Stream-stream join: pairs of one user's events at most ``within`` apart."""
    a = left.withWatermark("ts", LATE).select(F.col("oid").alias("a_oid"), F.col("ts").alias("a_ts"), F.col("user_id").alias("a_user"))
    b = right.withWatermark("ts", LATE).select(F.col("oid").alias("b_oid"), F.col("ts").alias("b_ts"), F.col("user_id").alias("b_user"))
    return a.join(b, (F.col("a_user") == F.col("b_user")) & (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"INTERVAL {within}"))).select("a_oid", "b_oid")


def drift(points: DataFrame, width: str = "5 days") -> DataFrame:
    """Counts by window and partition, to watch the balance of a fixed f."""
    return points.withWatermark("ts", LATE).groupBy(F.window("ts", width), "f").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "f", "n")


def scratch(spark: SparkSession, label: str) -> str:
    """A new path in the shared folder of ``spark.checkpoint.dir``; in a local temporary one only in local mode."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        root = f"file://{tempfile.gettempdir()}/geobulk-{spark.sparkContext.applicationId}"
    return f"{root.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def finish(stream: DataFrame, mode: str = "append", shared: str | None = None) -> DataFrame:
    """Run a stream over what there is and return its result as a table of the shared folder.

    In append mode windows close by the watermark; 'complete' writes the last state of an aggregation.
    """
    spark = stream.sparkSession
    base = f"{shared.rstrip('/')}/stream-{uuid.uuid4().hex}" if shared else scratch(spark, "stream")
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/check").trigger(availableNow=True)
    if mode == "append":
        query = writer.format("parquet").option("path", f"{base}/out").start()
    else:
        query = writer.foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(f"{base}/out")).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")
