"""Tile quality: bad pixels, run-length bitmaps by tile and by file, splits of whole tiles, and what is done with the result."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rle import RUNS, bad_bits, decode_payload, runs_of


def bad_pixel(samples: Column, lo: int, hi: int, side: str = "both", strict: bool = True) -> Column:
    """All samples below lo, or all above hi."""
    least, most = F.array_min(samples), F.array_max(samples)
    dark, bright = (most < lo, least > hi) if strict else (most <= lo, least >= hi)
    return {"low": dark, "high": bright, "both": dark | bright}[side]


def bad_pixel_channels(samples: Column, lo: list[int], hi: list[int]) -> Column:
    """The same with thresholds of its own for every channel."""
    dark = bright = F.lit(True)
    for k, (a, b) in enumerate(zip(lo, hi, strict=True)):
        dark, bright = dark & (samples[k] < a), bright & (samples[k] > b)
    return dark | bright


def pixel_bits(pixels: DataFrame, lo: int, hi: int, side: str = "both") -> DataFrame:
    """file, tile, pos and bit of one row a pixel."""
    return pixels.select("file", "tile", "pos", bad_pixel(F.col("samples"), lo, hi, side).cast("int").alias("bit"))


def runs_of_bits(bits: DataFrame) -> DataFrame:
    """Runs (file, tile, run, bit, len) of bits in rows: consecutive equal bits keep the difference of two row numbers."""
    tile = Window.partitionBy("file", "tile").orderBy("pos")
    island = (F.row_number().over(tile) - F.row_number().over(Window.partitionBy("file", "tile", "bit").orderBy("pos"))).alias("island")
    grouped = bits.select("file", "tile", "pos", "bit", island).groupBy("file", "tile", "bit", "island").agg(F.min("pos").alias("start"), F.count(F.lit(1)).cast("int").alias("len"))
    return grouped.select("file", "tile", (F.row_number().over(Window.partitionBy("file", "tile").orderBy("start")) - 1).alias("run"), "start", "bit", "len")


def tile_runs(bits: DataFrame) -> DataFrame:
    """file, tile, n_pixels, n_bad and the run array of every tile, from bits in rows."""
    runs = F.transform(F.sort_array(F.collect_list(F.struct("start", "bit", "len"))), lambda r: F.struct(r["bit"].alias("bit"), r["len"].alias("len")))
    return runs_of_bits(bits).groupBy("file", "tile").agg(F.sum("len").alias("n_pixels"), F.sum(F.when(F.col("bit") == 1, F.col("len")).otherwise(0)).alias("n_bad"), runs.alias("rle"))


def tile_quality(tiles: DataFrame, lo: int, hi: int, side: str = "both", strict: bool = True) -> DataFrame:
    """file, tile, n_pixels, n_bad, rle of tiles with a binary payload: decoding, test and coding in one Arrow pass.

    Samples that do not fill a pixel are left out; a payload with a broken or unknown codec gives a row with null measures.
    """
    schema = f"n_pixels int, n_bad int, rle {RUNS}"

    @F.pandas_udf(schema)
    def measure(parts: Iterator[tuple[pd.Series, pd.Series, pd.Series]]) -> Iterator[pd.DataFrame]:
        for payloads, channels, codecs in parts:
            rows = []
            for p, c, codec in zip(payloads, channels, codecs, strict=True):
                try:
                    raw = np.frombuffer(decode_payload(bytes(p), codec), dtype=np.uint8)
                except Exception:  # quarantined: the tile is reported without measures
                    rows.append((None, None, None))
                    continue
                bits = bad_bits(raw[: len(raw) // c * c].reshape(-1, c), lo, hi, side, strict)
                first, lengths = runs_of(bits)
                rows.append((len(bits), int(bits.sum()), [{"bit": b, "len": n} for b, n in zip(first.tolist(), lengths.tolist(), strict=True)]))
            yield pd.DataFrame(rows, columns=["n_pixels", "n_bad", "rle"]).astype({"n_pixels": "Int32", "n_bad": "Int32"})

    codec = F.col("codec") if "codec" in tiles.columns else F.lit("raw")
    made = tiles.select("file", "tile", measure("payload", "channels", codec).alias("q"))
    return made.select("file", "tile", "q.n_pixels", "q.n_bad", "q.rle")


def merge_files(runs: DataFrame) -> DataFrame:
    """Runs (file, run, bit, len) of whole files from runs (file, tile, start, bit, len): tiles in order, equal neighbours joined.

    Only runs travel, never pixels. A file's runs are put in order by a window over its own rows, in memory that can spill.
    """
    order = Window.partitionBy("file").orderBy("tile", "start")
    marked = runs.withColumn("new", F.coalesce((F.col("bit") != F.lag("bit").over(order)).cast("int"), F.lit(1)))
    numbered = marked.withColumn("run", F.sum("new").over(order) - 1)
    return numbered.groupBy("file", "run").agg(F.first("bit").alias("bit"), F.sum("len").alias("len"))


def merge_raster(bits: DataFrame, per_row: int, width: int) -> DataFrame:
    """Runs of files whose tiles lie in a grid, ``per_row`` to a row, each ``width`` pixels wide: pixels in image-row order."""
    line = F.floor(F.col("tile") / per_row), F.floor(F.col("pos") / width)
    order = Window.partitionBy("file").orderBy(line[0], line[1], F.col("tile") % per_row, F.col("pos") % width)
    placed = bits.withColumn("at", F.row_number().over(order) - 1)
    return runs_of_bits(placed.select("file", F.lit(0).cast("long").alias("tile"), F.col("at").alias("pos"), "bit")).select("file", "run", "bit", "len")


def quality_stats(quality: DataFrame) -> DataFrame:
    """n_tiles, pixels, bad and blank tiles, runs and bytes of raw and coded bitmaps, by file."""
    ones = F.sum("n_bad")
    return quality.groupBy("file").agg(
        F.count(F.lit(1)).alias("n_tiles"), F.sum("n_pixels").cast("long").alias("n_pixels"), ones.cast("long").alias("n_bad"),
        F.sum(((F.col("n_pixels") > 0) & (F.col("n_bad") == F.col("n_pixels"))).cast("long")).alias("blank_tiles"),
        F.sum(F.size("rle").cast("long")).alias("n_runs"), F.sum(F.ceil(F.col("n_pixels") / 8)).cast("long").alias("raw_bytes"),
        F.sum(F.when(F.size("rle") > 0, 1 + F.aggregate("rle", F.lit(0), lambda a, r: a + F.when(r["len"] < 128, 1).when(r["len"] < 16384, 2).when(r["len"] < 2097152, 3).otherwise(4))).otherwise(0)).cast("long").alias("rle_bytes"),
    )


def blank_groups(quality: DataFrame, block: int = 4, percent: int = 50) -> DataFrame:
    """Groups of ``block`` neighbouring tiles with at least ``percent`` bad pixels."""
    grouped = quality.groupBy("file", F.floor(F.col("tile") / block).cast("long").alias("group_no")).agg(F.count(F.lit(1)).alias("n_tiles"), F.sum("n_pixels").cast("long").alias("n_pixels"), F.sum("n_bad").cast("long").alias("n_bad"))
    return grouped.where((F.col("n_pixels") > 0) & (100 * F.col("n_bad") >= percent * F.col("n_pixels")))


def best_source(quality: DataFrame) -> DataFrame:
    """For every tile position the file with the least share of bad pixels (in parts per million; ties: first by name)."""
    share = F.floor(F.col("n_bad") * 1000000 / F.col("n_pixels")).cast("long")
    ranked = quality.where("n_pixels > 0").groupBy("tile").agg(F.min(F.struct(share.alias("ppm"), "file", "n_pixels")).alias("b"), F.count(F.lit(1)).alias("n_sources"))
    return ranked.select("tile", "b.file", "b.ppm", "n_sources")


def resample(pixels: DataFrame, width: int, factor: int = 2, channels: int = 3) -> DataFrame:
    """Means of squares of ``factor`` by ``factor`` pixels (whole part) in tiles ``width`` pixels wide; as many tiles become one.

    Squares at the right and lower edge may hold fewer pixels; pos counts inside the new tile, by old tile, row and column.
    """
    block = factor * factor
    row, column = F.floor(F.floor(F.col("pos") / width) / factor), F.floor(F.col("pos") % width / factor)
    means = [F.floor(F.sum(F.col("samples")[k]) / F.count(F.lit(1))).cast("int") for k in range(channels)]
    small = pixels.groupBy("file", "tile", row.alias("row"), column.alias("col")).agg(F.array(*means).alias("samples"))
    order = Window.partitionBy("file", F.floor(F.col("tile") / block)).orderBy("tile", "row", "col")
    return small.select("file", F.floor(F.col("tile") / block).cast("long").alias("tile"), (F.row_number().over(order) - 1).alias("pos"), "samples")


def plan_splits(tiles: DataFrame, block: int) -> DataFrame:
    """Splits of whole tiles from tiles(file, tile, size): file, split_no, first_tile, n_tiles, byte_start, byte_end, blocks_touched.

    A tile opens a split when it would overflow the block; a tile larger than a block gets its own. The rule looks at the tile
    before only, so each file is one fold over the sizes of its tiles in order, 16 bytes a tile, and files are folded in parallel.
    """

    def fold(own: pa.Table) -> pa.Table:
        order = np.lexsort((own.column("size").to_numpy(), own.column("tile").to_numpy()))
        tile, size = own.column("tile").to_numpy()[order], own.column("size").to_numpy()[order]
        first, used = [], 0
        for k, n in enumerate(size.tolist()):
            if not k or (used + n > block and used > 0):
                first.append(k)
                used = n
            else:
                used += n
        begin = np.array(first)
        stop = np.cumsum(size)
        ends = np.append(begin[1:], len(size))
        return pa.table({
            "file": pa.array([own.column("file")[0].as_py()] * len(begin), pa.string()), "split_no": pa.array(np.arange(len(begin), dtype=np.int32)), "first_tile": pa.array(tile[begin]),
            "n_tiles": pa.array(ends - begin), "byte_start": pa.array((stop - size)[begin]), "byte_end": pa.array(stop[ends - 1]),
        })

    listed = tiles.select(F.col("file").cast("string").alias("file"), F.col("tile").cast("long").alias("tile"), F.col("size").cast("long").alias("size"))
    grouped = listed.groupBy("file").applyInArrow(fold, "file string, split_no int, first_tile long, n_tiles long, byte_start long, byte_end long")
    touched = F.when(F.col("byte_end") > F.col("byte_start"), F.floor((F.col("byte_end") - 1) / block) - F.floor(F.col("byte_start") / block) + 1).otherwise(0).cast("long")
    return grouped.withColumn("blocks_touched", touched)


def plan_splits_fixed(tiles: DataFrame, block: int) -> DataFrame:
    """The byte-blind baseline: splits of exactly one block, and how many tiles each file's cuts go through."""
    ended = tiles.withColumn("stop", F.sum("size").over(Window.partitionBy("file").orderBy("tile"))).withColumn("begin", F.col("stop") - F.col("size"))
    cuts = F.when(F.col("size") > 0, F.floor((F.col("stop") - 1) / block) - F.floor(F.col("begin") / block)).otherwise(0)
    return ended.groupBy("file").agg(F.ceil(F.max("stop") / block).cast("long").alias("n_splits"), F.sum((cuts > 0).cast("long")).alias("tiles_cut"))


def split_stats(splits: DataFrame, block: int) -> DataFrame:
    size = F.col("byte_end") - F.col("byte_start")
    return splits.groupBy("file").agg(
        F.count(F.lit(1)).alias("n_splits"), F.sum("n_tiles").alias("n_tiles"), F.sum((size > block).cast("long")).alias("oversize"),
        F.max("blocks_touched").alias("most_blocks"), F.max(size).cast("long").alias("largest"), F.min(size).cast("long").alias("smallest"),
    )


def files_per_reducer(files: DataFrame, reducers: int) -> DataFrame:
    """How many files each of ``reducers`` merges, dealt by a digest of their names, which no task has to see together."""
    placed = files.select("file").distinct().withColumn("reducer", F.conv(F.substring(F.md5("file"), 1, 8), 16, 10).cast("long") % reducers)
    return placed.groupBy("reducer").agg(F.count(F.lit(1)).alias("n_files"))


#: Folders of a tile table: what a task writes is bounded by them, not by the number of files.
FOLDERS = 32


def write_tiles(quality: DataFrame, path: str) -> None:
    """Tile rows in folders by a digest of the file, as the tasks that made them write them: no shuffle, and a file's bitmap is its rows by tile.

    Rows lie by file and tile inside a folder's parts, so that reading one file skips the others' row groups.
    """
    kinds = {"tile": "long", "n_pixels": "long", "n_bad": "long", "rle": RUNS}
    rows = quality.select("file", *[F.col(c).cast(k).alias(c) for c, k in kinds.items()], (F.crc32("file") % FOLDERS).cast("int").alias("file_folder"))
    rows.sortWithinPartitions("file_folder", "file", "tile").write.partitionBy("file_folder").mode("overwrite").parquet(path)


def file_view(spark, path: str, file: str | None = None) -> DataFrame:
    """The tile rows of all files, or of one, whose folder alone is then read."""
    columns = ("tile", "n_pixels", "n_bad", "rle", "file")
    rows = spark.read.schema(f"file string, tile long, n_pixels long, n_bad long, rle {RUNS}, file_folder int").parquet(path)
    if file is not None:
        rows = rows.where((F.col("file_folder") == zlib.crc32(file.encode()) % FOLDERS) & (F.col("file") == file)).orderBy("tile")
    return rows.select(*columns)


def blank_runs(quality: DataFrame, least: int = 2) -> DataFrame:
    """(file, first_tile, n_tiles) of ``least`` or more blank tiles in a row (tile numbers that follow each other)."""
    blank = quality.where((F.col("n_pixels") > 0) & (F.col("n_bad") == F.col("n_pixels"))).select("file", "tile")
    island = F.col("tile") - F.row_number().over(Window.partitionBy("file").orderBy("tile"))
    return blank.withColumn("island", island).groupBy("file", "island").agg(F.min("tile").alias("first_tile"), F.count(F.lit(1)).alias("n_tiles")).where(F.col("n_tiles") >= least).drop("island")
