"""Tiles from JPEG and PNG files, decoded by the engine's image source on the executors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def image_tiles(spark: SparkSession, path: str) -> DataFrame:
    """file, tile, width, height, channels, codec and raw payload of the pictures <path>/<file>/<tile>.<ending>.

    The file is the folder's name and the tile the number in the picture's; pictures that cannot be decoded are rows with a null
    payload, so that they are counted and not lost. Samples come in the image source's order, blue, green, red.
    """
    read = spark.read.format("image").option("dropInvalid", False).option("pathGlobFilter", "*").option("recursiveFileLookup", True).load(path)
    place = F.split("image.origin", "/")
    tile = F.regexp_extract(F.element_at(place, -1), "([0-9]+)", 1).cast("long")
    good = F.col("image.height") > 0
    return read.select(
        F.element_at(place, -2).alias("file"), tile.alias("tile"), F.col("image.width").alias("width"), F.col("image.height").alias("height"),
        F.when(good, F.col("image.nChannels")).otherwise(1).alias("channels"), F.lit("raw").alias("codec"), F.when(good, F.col("image.data")).alias("payload"),
    )
