"""The partitioning function f: from a sample in curve order to splitters, and from points to partitions 1..R.

Partition j holds the codes above splitter j-1 up to and including splitter j. Splitters may repeat; the partitions between
equal ones are empty. Evaluating f is an expression, never a join.
"""

from __future__ import annotations

import json
from bisect import bisect_left
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.curves import curve

#: Codes that one sort on the driver may hold, as an array of 8 bytes each (32 MB); beyond it the sample is sorted by the cluster.
DRIVER_CODES = 4_000_000
#: Partitions up to which f is a tree of comparisons in generated code.
CASE_LIMIT = 256


def ranks(size: int, partitions: int, stride: str = "proportional") -> list[int]:
    """1-based sample ranks of the partitions - 1 splitters."""
    if size == 0:
        return []
    if stride == "proportional":
        return [max(1, k * size // partitions) for k in range(1, partitions)]
    if stride == "fixed":
        step = max(1, size // partitions)
        return [min(size, k * step) for k in range(1, partitions)]
    raise ValueError("stride is 'proportional' or 'fixed'")


@dataclass(frozen=True)
class Partitioner:
    """f as a value: its curve, number of partitions and splitters."""

    splitters: tuple[int, ...]
    partitions: int
    curve: str = "z"

    def __call__(self, code: int) -> int:
        return 1 + bisect_left(self.splitters, code)

    def column(self, z: Column) -> Column:
        """f of a code column; null where the code is null."""
        return F.when(z.isNotNull(), self._of(z))

    def _of(self, z: Column) -> Column:
        if not self.splitters:
            return F.lit(1)
        if self.partitions > CASE_LIMIT:
            return _searcher(self.splitters)(F.coalesce(z, F.lit(0).cast("long")))

        def tree(lo: int, hi: int) -> Column:
            if lo == hi:
                return F.lit(lo + 1)
            mid = (lo + hi) // 2
            return F.when(z <= F.lit(self.splitters[mid]), tree(lo, mid)).otherwise(tree(mid + 1, hi))

        return tree(0, len(self.splitters))

    def assign(self, df: DataFrame, z: str = "z", name: str = "f", nulls: str = "reject") -> DataFrame:
        """``df`` with its partition numbers. Rows without a code belong to no partition: they are left out, or kept with a null f."""
        if nulls not in ("reject", "keep"):
            raise ValueError("nulls is 'reject' or 'keep'")
        coded = df.where(F.col(z).isNotNull()) if nulls == "reject" else df
        return coded.withColumn(name, self.column(F.col(z)))

    def code(self, df: DataFrame) -> DataFrame:
        return df.withColumn("z", curve(self.curve)(F.col("x"), F.col("y")))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(k, z) for k, z in enumerate(self.splitters, 1)], "k int, z long")

    def save(self, spark: SparkSession, path: str) -> None:
        doc = json.dumps({"curve": self.curve, "partitions": self.partitions, "splitters": self.splitters})
        spark.createDataFrame([(doc,)], "value string").coalesce(1).write.mode("overwrite").text(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> Partitioner:
        doc = json.loads(spark.read.text(path).first()[0])
        return Partitioner(tuple(doc["splitters"]), doc["partitions"], doc["curve"])


def _searcher(splitters: tuple[int, ...]):
    edges = np.array(splitters, dtype=np.int64)

    @F.pandas_udf("int")
    def search(z: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(edges, z.to_numpy(), side="left").astype(np.int32) + 1)

    return search


def ranked(sample: DataFrame) -> DataFrame:
    """sample(z, oid) with its 1-based rank in curve order, without a window over all rows in one task.

    A range shuffle sorts the sample; each partition's count gives the offset of the next.
    """
    placed = sample.repartitionByRange("z", "oid").withColumn("p", F.spark_partition_id())
    counts = placed.groupBy("p").agg(F.count(F.lit(1)).alias("n"))
    before = counts.withColumn("before", F.coalesce(F.sum("n").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("p", "before")
    within = F.row_number().over(Window.partitionBy("p").orderBy("z", "oid"))
    return placed.withColumn("r", within).join(F.broadcast(before), "p").select("z", "oid", (F.col("r") + F.col("before")).alias("rank"))


def fit_splitters(sample: DataFrame, partitions: int, stride: str = "proportional", mode: str = "auto", curve_name: str = "z") -> Partitioner:
    """Learn f from sample(z, oid).

    mode 'driver' sorts the codes in one place, 'distributed' ranks them by a range shuffle and brings R - 1 rows, 'sketch'
    keeps a quantile sketch only, and 'auto' takes the first up to ``DRIVER_CODES`` codes.
    """
    if partitions < 1:
        raise ValueError("at least one partition")
    if partitions == 1:
        return Partitioner((), 1, curve_name)
    if mode == "sketch":
        shares = [k / partitions for k in range(1, partitions)]
        got = sample.agg(F.percentile_approx("z", shares, 10_000)).first()[0]
        return Partitioner(tuple(got or ()), partitions, curve_name)
    sample = sample.where(F.col("z").isNotNull())
    if mode == "auto":
        few = sample.select("z").limit(DRIVER_CODES + 1)
        mode = "driver" if few.count() <= DRIVER_CODES else "distributed"
    if mode == "driver":  # equal codes give equal splitters, so the codes alone are sorted
        codes = np.sort(sample.select(F.col("z").cast("long")).toArrow().column(0).to_numpy())
        return Partitioner(tuple(int(codes[r - 1]) for r in ranks(len(codes), partitions, stride)), partitions, curve_name)
    size = sample.count()
    wanted = ranks(size, partitions, stride)
    if not wanted:
        return Partitioner((), partitions, curve_name)
    found = {r["rank"]: r["z"] for r in ranked(sample.select("z", "oid")).where(F.col("rank").isin(sorted(set(wanted)))).collect()}
    return Partitioner(tuple(found[r] for r in wanted), partitions, curve_name)


def fit_many(sample: DataFrame, partitions: tuple[int, ...], curve_name: str = "z") -> dict[int, Partitioner]:
    """One f for each number of partitions, from one sort of sample(z, oid)."""
    sample = sample.where(F.col("z").isNotNull())
    if sample.select("z").limit(DRIVER_CODES + 1).count() > DRIVER_CODES:
        return {r: fit_splitters(sample, r, mode="distributed", curve_name=curve_name) for r in partitions}
    codes = np.sort(sample.select(F.col("z").cast("long")).toArrow().column(0).to_numpy())
    return {r: Partitioner(tuple(int(codes[k - 1]) for k in ranks(len(codes), r)) if r > 1 else (), r, curve_name) for r in partitions}


def boxes_by_r(coded: DataFrame, fs: dict[int, Partitioner]) -> DataFrame:
    """(r, f, n, xmin, ymin, xmax, ymax) of all partitions of several settings, in one pass over points(x, y, z)."""
    each = F.explode(F.array(*[F.struct(F.lit(r).alias("r"), f.column(F.col("z")).alias("f")) for r, f in fs.items()]))
    placed = coded.where(F.col("z").isNotNull()).select("x", "y", each.alias("p"))
    return placed.groupBy("p.r", "p.f").agg(F.count(F.lit(1)).alias("n"), F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax"))


def assign_hash(df: DataFrame, partitions: int) -> DataFrame:
    """No locality: the id modulo the number of partitions."""
    return df.withColumn("f", (F.pmod(F.col("oid"), F.lit(partitions)) + 1).cast("int"))


def assign_grid(df: DataFrame, side: int, bits: int = 16) -> DataFrame:
    """Uniform grid of side x side cells, no sample."""
    cell = lambda c: F.floor(F.col(c) * side / (1 << bits))
    return df.withColumn("f", (cell("x") * side + cell("y") + 1).cast("int"))


def assign_equal_width(df: DataFrame, partitions: int, bits: int = 16) -> DataFrame:
    """Equal ranges of codes, no sample."""
    return df.withColumn("f", (F.floor(F.col("z") * partitions / (1 << (2 * bits))) + 1).cast("int"))


def assign_range(df: DataFrame, partitions: int) -> DataFrame:
    """The engine's own range partitioner, its partition number as f."""
    return df.repartitionByRange(partitions, "z").withColumn("f", (F.spark_partition_id() + 1).cast("int"))


def shuffle_by_f(df: DataFrame, partitions: int) -> DataFrame:
    """One task a partition of f, its number as column task: the one large shuffle of a build, reused by what works inside tasks."""
    return df.withColumn("task", (F.col("f") - 1).cast("int")).repartitionById(partitions, "task")


def splitter_error(full: DataFrame, f: Partitioner, rows: int) -> DataFrame:
    """Rank of every splitter among all codes against the wanted rank: k, z, rank, wanted, off."""
    sizes = f.assign(full).groupBy("f").agg(F.count(F.lit(1)).alias("n"))
    spark = full.sparkSession
    edges = f.frame(spark).withColumn("f", F.col("k"))
    everything = spark.range(1, f.partitions + 1).select(F.col("id").cast("int").alias("f"))
    filled = everything.join(sizes, "f", "left").select("f", F.coalesce("n", F.lit(0)).alias("n"))
    cum = filled.withColumn("rank", F.sum("n").over(Window.orderBy("f").rowsBetween(Window.unboundedPreceding, 0)))
    wanted = F.floor(F.col("k") * F.lit(rows) / f.partitions).cast("long")
    return edges.join(cum, "f").select("k", "z", F.col("rank").cast("long").alias("rank"), wanted.alias("wanted"), (F.col("rank") - wanted).cast("long").alias("off"))


def balance_drift(f: Partitioner, df: DataFrame, rows: int) -> DataFrame:
    """Part sizes of new data under an old f against the equal share, in parts per thousand."""
    sizes = f.assign(df).groupBy("f").agg(F.count(F.lit(1)).alias("n"))
    return sizes.select("f", "n", F.floor(F.col("n") * 1000 * f.partitions / F.lit(rows)).cast("long").alias("per_mille"))
