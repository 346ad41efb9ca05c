"""Point and raster views of the given tables, on integer grids, and the CSV point source."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CSV_SCHEMA = "oid LONG, x DOUBLE, y DOUBLE, bad STRING"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _scaled(value: Column, top: int) -> Column:
    """value * 65536 div top for whole, non-negative values: exact, as all products are below 2^53."""
    return F.floor(value.cast("long") * 65536 / top).cast("long")


def on_grid(bits: int = 16) -> Column:
    """Whether a row has coordinates, and on the grid."""
    return F.col("x").isNotNull() & F.col("y").isNotNull() & F.col("x").between(0, (1 << bits) - 1) & F.col("y").between(0, (1 << bits) - 1)


def points(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """(oid, x, y) of a view: lineitem, events, orders, embeddings, customer or supplier. Rows without coordinates are left out."""
    return raw_points(spark, sf_dir, view).where(F.col("x").isNotNull() & F.col("y").isNotNull())


def rejected(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """One row: how many rows a view has, and how many have no coordinates or lie off the grid."""
    missing = F.col("x").isNull() | F.col("y").isNull()
    return raw_points(spark, sf_dir, view).agg(F.count(F.lit(1)).alias("n"), F.count_if(missing).alias("n_missing"), F.count_if(~missing & ~on_grid()).alias("n_outside")).select(F.lit(view).alias("view"), "*")


def raw_points(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """(oid, x, y) of every row of a view."""
    df = table(spark, sf_dir, view)
    days = lambda c: F.datediff(F.col(c).cast("date"), F.lit("1995-01-01").cast("date"))
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    if view == "lineitem":
        oid = ((F.col("l_orderkey") * 8 + F.col("l_linenumber")) * 32768 + F.col("l_partkey")) * 1024 + F.col("l_suppkey")
        return df.select(oid.alias("oid"), _scaled(days("l_shipdate"), 2560).alias("x"), _scaled(cents("l_extendedprice"), 10500000).alias("y"))
    if view == "events":
        seconds = F.unix_seconds(F.col("ts").cast("timestamp")) - F.unix_seconds(F.lit("2024-01-01 00:00:00").cast("timestamp"))
        return df.select(F.col("event_id").alias("oid"), _scaled(seconds, 2592000).alias("x"), F.least(F.lit(65535).cast("long"), cents("value")).alias("y"))
    if view == "orders":
        return df.select(F.col("o_orderkey").alias("oid"), _scaled(days("o_orderdate"), 2560).alias("x"), _scaled(cents("o_totalprice"), 50000000).alias("y"))
    if view == "embeddings":
        at = lambda k: F.floor((F.col("embedding")[k].cast("double") + 1) * 32768).cast("long")
        return df.select(F.col("vec_id").alias("oid"), at(0).alias("x"), at(1).alias("y"))
    if view in ("customer", "supplier"):
        p = view[0]
        return df.select(F.col(f"{p}_{'cust' if p == 'c' else 'supp'}key").alias("oid"), _scaled(F.col(f"{p}_nationkey"), 25).alias("x"), _scaled(cents(f"{p}_acctbal") + 100000, 1100000).alias("y"))
    raise ValueError(f"no point view of {view}")


def lat_lon(df: DataFrame) -> DataFrame:
    """Grid points with the latitude and longitude of a state-sized box."""
    return df.withColumns({"lat": 24.5 + F.col("y") * 7.0 / 65536, "lon": -87.6 + F.col("x") * 7.6 / 65536})


def csv_points(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(good points, rejected lines) of a CSV file with an explicit schema."""
    read = spark.read.csv(path, schema=CSV_SCHEMA, mode="PERMISSIVE", columnNameOfCorruptRecord="bad")
    good = F.col("bad").isNull() & F.col("oid").isNotNull() & F.col("x").isNotNull() & F.col("y").isNotNull()
    return read.where(good).drop("bad"), read.where(~good)


def pixels_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a pixel: file, tile, pos and three samples."""
    from pyspark.sql import Window

    df = table(spark, sf_dir, "lineitem")
    tile = (F.col("l_partkey") % 16).alias("tile")
    order = Window.partitionBy("l_suppkey", F.col("l_partkey") % 16).orderBy("l_partkey", "l_orderkey", "l_linenumber", "l_extendedprice")
    part = lambda v, top: F.floor(v.cast("long") * 255 / top).cast("int")
    samples = F.array(part(F.col("l_quantity") - 1, 49), part(F.round(F.col("l_discount") * 100), 10), part(F.round(F.col("l_tax") * 100), 8))
    return df.select(F.col("l_suppkey").cast("string").alias("file"), tile, (F.row_number().over(order) - 1).alias("pos"), samples.alias("samples"), "l_returnflag", "l_linestatus")


def pixels_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a pixel, one sample: file is the user, tile the day."""
    from pyspark.sql import Window

    df = table(spark, sf_dir, "events")
    order = Window.partitionBy("user_id", F.col("ts").cast("date")).orderBy("ts", "event_id")
    sample = F.least(F.lit(255), F.floor("value").cast("int"))
    return df.select(F.col("user_id").cast("string").alias("file"), F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("tile"), (F.row_number().over(order) - 1).alias("pos"), F.array(sample).alias("samples"))


def tiles(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """One row a tile: file, tile, channels and raw payload."""
    df = table(spark, sf_dir, view)
    if view == "documents":
        return df.select(F.col("source").alias("file"), F.col("doc_id").alias("tile"), F.lit(3).alias("channels"), F.encode(F.coalesce("text", F.lit("")), "utf-8").alias("payload"))
    if view == "pages":
        return df.select((F.col("page_id") % 8).cast("string").alias("file"), F.col("page_id").alias("tile"), F.lit(3).alias("channels"), F.encode(F.coalesce("html", F.lit("")), "utf-8").alias("payload"))
    if view == "embeddings":
        hexed = F.array_join(F.transform("embedding", lambda e: F.lpad(F.hex(F.floor((e.cast("double") + 1) * 128).cast("long")), 2, "0")), "")
        return df.select(F.col("label").cast("string").alias("file"), F.col("vec_id").alias("tile"), F.lit(4).alias("channels"), F.unhex(hexed).alias("payload"))
    raise ValueError(f"no tile view of {view}")
