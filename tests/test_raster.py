"""Pixel truth table, run-length codes, splits, the tile container and streams."""

import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from geobulk.functions import rle
from geobulk.operators import raster
from geobulk.sources import tilebox


def test_pixel_truth_table(spark):
    rows = [([0, 0, 0], True), ([255, 255, 255], True), ([0, 255, 0], False), ([102] * 3, False), ([153] * 3, False), ([0], True)]
    df = spark.createDataFrame(rows, "samples array<int>, want boolean")
    assert df.where(raster.bad_pixel(F.col("samples"), 102, 153) != F.col("want")).count() == 0
    px = np.array([r[0] for r in rows[:5]])
    assert rle.bad_bits(px, 102, 153).tolist() == [1, 1, 0, 0, 0]
    assert rle.bad_bits(px, 102, 153, strict=False).tolist() == [1, 1, 0, 1, 1]
    assert rle.bad_bits(px, 102, 153, "low").tolist() == [1, 0, 0, 0, 0]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 1), max_size=400))
def test_run_length_round_trip(bits):
    array = np.array(bits, dtype=np.uint8)
    first, lengths = rle.runs_of(array)
    assert np.repeat(first, lengths).tolist() == bits and (np.diff(first) != 0).all()
    assert rle.from_binary(rle.to_binary(array)).tolist() == bits


def test_tile_edge_cases_and_codecs(spark):
    raw = bytes([0, 0, 0, 9, 200, 9, 255, 255, 255, 7])
    rows = [("a", 1, 3, "raw", bytearray(raw)), ("a", 2, 3, "deflate", bytearray(zlib.compress(raw))), ("a", 3, 3, "raw", bytearray()), ("a", 4, 3, "jpeg2000", bytearray(raw))]
    got = {r["tile"]: r for r in raster.tile_quality(spark.createDataFrame(rows, "file string, tile int, channels int, codec string, payload binary"), 102, 153).collect()}
    assert (got[1]["n_pixels"], got[1]["n_bad"]) == (3, 2) and got[1]["rle"] == got[2]["rle"] == [(1, 1), (0, 1), (1, 1)]
    assert got[3]["n_pixels"] == 0 and got[3]["rle"] == [] and got[4]["n_pixels"] is None


def test_splits_keep_tiles_whole(spark):
    sizes = [5, 5, 7, 30, 1, 1, 1]
    df = spark.createDataFrame([("f", k, n) for k, n in enumerate(sizes)], "file string, tile int, size long")
    got = [(r["first_tile"], r["n_tiles"], r["byte_start"], r["byte_end"]) for r in raster.plan_splits(df, 12).orderBy("split_no").collect()]
    assert got == [(0, 2, 0, 10), (2, 1, 10, 17), (3, 1, 17, 47), (4, 3, 47, 50)]
    assert tilebox.greedy(sizes, 12) == [(0, 2), (2, 3), (3, 4), (4, 7)]


def test_container_round_trip(spark, tmp_path):
    spark.dataSource.register(tilebox.TileBox)
    rows = [(f"file{k % 2}", k, "raw", 1, 2, 3, bytearray([k] * (6 + k))) for k in range(9)]
    df = spark.createDataFrame(rows, tilebox.SCHEMA)
    df.repartition(2, "file").write.format("tilebox").mode("append").option("path", str(tmp_path / "boxes")).save()
    back = spark.read.format("tilebox").option("path", str(tmp_path / "boxes")).option("block", 20).load()
    assert back.rdd.getNumPartitions() > 2
    assert sorted(tuple(r) for r in back.collect()) == sorted((a, b, c, d, e, f, g) for a, b, c, d, e, f, g in rows)


def test_image_source_decodes_png(spark, tmp_path):
    import struct

    def chunk(kind, data):
        return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))

    line = b"\x00" + bytes([10, 20, 30]) * 4
    png = b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", 4, 4, 8, 2, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(line * 4)) + chunk(b"IEND", b"")
    (tmp_path / "t.png").write_bytes(png)
    image = spark.read.format("image").load(str(tmp_path)).select("image.*").first()
    assert (image["height"], image["width"], bytes(image["data"][:3])) == (4, 4, bytes([30, 20, 10]))


def test_merge_is_independent_of_order(spark):
    rows = [("f", t, p, int((t + p) % 3 == 0)) for t in range(3) for p in range(5)]
    bits = spark.createDataFrame(rows, "file string, tile int, pos int, bit int")
    whole = [b for _, _, _, b in rows]
    first, lengths = rle.runs_of(np.array(whole, dtype=np.uint8))
    for shuffled in (bits, bits.repartition(5), bits.orderBy(F.desc("pos"))):
        got = [(r["bit"], r["len"]) for r in raster.merge_files(raster.runs_of_bits(shuffled)).orderBy("run").collect()]
        assert got == list(zip(first.tolist(), lengths.tolist(), strict=True))


def test_table_functions(spark):
    rle.register(spark)
    code = rle.to_binary(np.array([1, 1, 0], dtype=np.uint8)).hex()
    assert [tuple(r) for r in spark.sql(f"SELECT * FROM rle_explode(unhex('{code}'))").collect()] == [(0, 1), (1, 1), (2, 0)]
    assert spark.sql("SELECT * FROM z_ranges(0, 0, 1, 1, 4)").first() == (0, 3)
    assert spark.sql("SELECT bad_pixel(array(1, 2), 3, 9)").first()[0] is True
    with pytest.raises(ValueError):
        rle.decode_payload(b"", "unknown")


def test_late_rows_are_dropped(spark, tmp_path):
    from geobulk.streaming import streams

    for k, rows in enumerate(([(1, "2024-01-01 00:10:00", 1, 1)], [(2, "2024-01-03 00:00:00", 1, 1)], [(5, "2024-01-03 00:30:00", 1, 1)], [(3, "2024-01-01 00:20:00", 1, 1), (4, "2024-01-03 01:00:00", 1, 1)])):
        spark.createDataFrame(rows, "oid long, ts string, x long, y long").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.parquet(str(tmp_path / "in" / str(k)))
    # Files are read in the order of their times.
    import os

    for k in range(4):  # rows are held late against the watermark of the batch before
        for name in os.listdir(tmp_path / "in" / str(k)):
            os.utime(tmp_path / "in" / str(k) / name, (1_700_000_000 + k * 100,) * 2)
    source = spark.readStream.schema("oid long, ts timestamp, x long, y long").option("maxFilesPerTrigger", 1).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    got = streams.finish(streams.tumbling_mbr(source.withColumn("f", F.lit(1))), "append", f"file://{tmp_path}")
    assert [(str(r["start"])[:10], r["n"]) for r in got.collect()] == [("2024-01-01", 1)]
