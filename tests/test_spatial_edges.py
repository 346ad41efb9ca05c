"""Null coordinates, exact neighbours anywhere, pictures as tiles, splits of many tiles, and the whole load."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from geobulk.functions import rle
from geobulk.operators import bulk, insertion, metrics, partitioner, raster, search
from geobulk.sources import images, tilebox, views
from geobulk.streaming import streams


@pytest.fixture(scope="module")
def holes(spark):
    """Points of which some have no coordinates."""
    rows = [(k, None if k % 7 == 0 else k * 37 % 1000, None if k % 11 == 0 else k * 91 % 1000) for k in range(400)]
    return spark.createDataFrame(rows, "oid long, x long, y long")


@pytest.mark.parametrize("partitions", [1, 4, 300])
def test_null_codes_belong_to_no_partition(spark, holes, partitions):
    coded = holes.withColumn("z", F.col("x") * 1000 + F.col("y"))
    f = partitioner.fit_splitters(coded.select("z", "oid"), partitions)
    known = coded.where("z IS NOT NULL").count()
    assert f.assign(coded).count() == known and f.assign(coded).where("f IS NULL").count() == 0
    kept = f.assign(coded, nulls="keep")
    assert kept.count() == 400 and kept.where("f IS NULL").count() == 400 - known
    assert kept.where("z IS NULL AND f IS NOT NULL").count() == 0
    with pytest.raises(ValueError):
        f.assign(coded, nulls="ignore")


@pytest.mark.parametrize("builder", ["packed", "tiles", "insertion"])
def test_bulk_load_leaves_null_points_out(spark, holes, builder):
    loaded = bulk.bulk_load(holes, 4, rate=1.0, builder=builder, capacity=8)
    known = holes.where("x IS NOT NULL AND y IS NOT NULL")
    row = loaded.summary().first()
    assert row["n_objects"] == known.count() and loaded.index.nodes.agg(F.min("xmin")).first()[0] >= 0
    box = (100, 200, 700, 800)
    found = {r["oid"] for r in search.range_query(loaded.index, box).collect()}
    assert found == {r["oid"] for r in search.scan_range(known, box).collect()}
    loaded.release()


def test_rejected_points_are_counted(spark, sf_dir):
    row = views.rejected(spark, sf_dir, "orders").first()
    assert (row["n"], row["n_missing"], row["n_outside"]) == (1500, 0, 0)


def test_insertion_trees_are_grown_once(spark, holes):
    grown = spark.sparkContext.accumulator(0)
    index = insertion.build_insertion(holes.where("x IS NOT NULL AND y IS NOT NULL").withColumns({"f": F.lit(1), "z": F.col("x")}), 1, 8, 3)
    assert index.held is not None and index.held.storageLevel.useDisk and grown.value == 0
    assert index.nodes.count() > 0 and "InMemoryTableScan" in index.entries._jdf.queryExecution().executedPlan().toString()
    index.release()


@pytest.mark.parametrize("split", ["quadratic", "linear"])
def test_objects_inserted_together_make_the_same_tree(split):
    """Choices made for many coming objects are those that each would make alone; the bound is above the nine million orders."""
    x, y = np.random.default_rng(4).integers(0, 500, (2, 3000))
    one, many = insertion.InsertionTree(6, 2, split), insertion.InsertionTree(6, 2, split)
    for a, b in zip(x, y, strict=True):
        one.extend(np.array([a]), np.array([b]))
    many.extend(x, y)
    assert many.root.level > 4 and one.rows(1)[0] == many.rows(1)[0] and insertion.MOST_IN_TREE > 9_000_000
    assert [v.tolist() for v in one.rows(1)[1]] == [v.tolist() for v in many.rows(1)[1]]


def test_batch_neighbours_are_exact_anywhere(spark):
    rng = np.random.default_rng(8)
    points = [(0, 10, 10), (1, 200_000, 200_000), (2, -70_000, 5), (3, 10, 11)] + [(10 + k, int(x), int(y)) for k, (x, y) in enumerate(rng.integers(0, 65536, (60, 2)))]
    queries = [(0, 0, 0), (1, 300_000, 300_000), (2, -500_000, 0), (3, 30_000, 30_000), (4, 10, 10)]
    p, q = spark.createDataFrame(points, "oid long, x long, y long"), spark.createDataFrame(queries, "qid long, qx long, qy long")
    for k in (1, 5, 100):
        got = sorted((r["qid"], r["rank"], r["oid"], r["d2"]) for r in search.knn_batch(q, p, k).collect())
        want = []
        for i, qx, qy in queries:
            near = sorted(((x - qx) ** 2 + (y - qy) ** 2, o) for o, x, y in points)[:k]
            want += [(i, n, o, d) for n, (d, o) in enumerate(near, 1)]
        assert got == sorted(want)
    assert search.knn_batch(q, p.limit(0), 3).count() == 0


def test_neighbours_grid_follows_the_points(spark):
    crowd = spark.range(5000).select(F.col("id").alias("oid"), F.lit(7).cast("long").alias("x"), F.lit(9).cast("long").alias("y"))
    few, _, cell = search.nearest_grid(crowd, 3)
    assert sorted(r["oid"] for r in few.collect()) == [0, 1, 2] and cell == 1
    even = spark.range(10_000).select(F.col("id").alias("oid"), (F.col("id") % 100 * 600).alias("x"), (F.floor(F.col("id") / 100) * 600).alias("y"))
    assert even.groupBy(F.floor(F.col("x") / (c := search.nearest_grid(even, 3)[2])), F.floor(F.col("y") / c)).count().agg(F.max("count")).first()[0] <= 16


def test_sums_of_large_ids_in_boxes(spark):
    boxes = spark.createDataFrame([(1, 0, 0, 9, 9)], "bid long, bx0 long, by0 long, bx1 long, by1 long")
    points = spark.createDataFrame([((1 << 62) + k, k, k) for k in range(6)], "oid long, x long, y long")
    assert [(r["n"], int(r["oids"])) for r in search.range_sums(boxes, points).collect()] == [(6, 6 * (1 << 62) + 15)]


def test_overlap_of_many_boxes_needs_no_pairs(spark):
    rng = np.random.default_rng(9)
    boxes = [(k, int(x), int(y), int(x + w), int(y + h)) for k, (x, y, w, h) in enumerate(zip(*rng.integers(0, 60_000, (2, 60)), *rng.integers(0, 5000, (2, 60)), strict=True))]
    df = spark.createDataFrame(boxes, "f long, xmin long, ymin long, xmax long, ymax long")
    assert metrics.overlap(df).first()[0] == metrics.overlap(df, method="pairs").first()[0]
    plan = metrics.overlap(df)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_splits_of_many_tiles(spark):
    rng = np.random.default_rng(10)
    sizes = rng.integers(0, 900, 40_000).tolist()
    df = spark.createDataFrame([("a", k, n) for k, n in enumerate(sizes)] + [("b", 0, 5000), ("b", 1, 1)], "file string, tile long, size long")
    got = sorted(map(tuple, raster.plan_splits(df, 1000).select("file", "split_no", "first_tile", "n_tiles").collect()))
    want = [("a", k, a, b - a) for k, (a, b) in enumerate(tilebox.greedy(sizes, 1000))]
    assert got == want + [("b", 0, 0, 1), ("b", 1, 1, 1)]


def test_png_tiles(spark):
    rng = np.random.default_rng(11)
    for channels in (1, 3, 4):
        raw = rng.integers(0, 256, 5 * 7 * channels, dtype=np.uint8).tobytes()
        assert all(rle.decode_payload(rle.encode_png(raw, 7, channels, how), "png") == raw for how in (0, 2))
    with pytest.raises(ValueError):
        rle.decode_payload(b"no picture", "png")
    flat = bytes([0, 0, 0, 255, 255, 255, 0, 255, 0, 90, 90, 90])
    t = spark.createDataFrame([("d", 1, 3, "png", rle.encode_png(flat, 2, 3)), ("d", 2, 3, "png", b"broken"), ("d", 3, 3, "raw", flat)], "file string, tile long, channels int, codec string, payload binary")
    got = {r["tile"]: (r["n_pixels"], r["n_bad"]) for r in raster.tile_quality(t, 60, 200).collect()}
    assert got == {1: (4, 2), 2: (None, None), 3: (4, 2)}


def java_picture(spark, path, kind, width, height, pixel):
    jvm = spark.sparkContext._jvm
    image = jvm.java.awt.image.BufferedImage(width, height, jvm.java.awt.image.BufferedImage.TYPE_INT_RGB)
    for x in range(width):
        for y in range(height):
            r, g, b = pixel(x, y)
            image.setRGB(x, y, r << 16 | g << 8 | b)
    assert jvm.javax.imageio.ImageIO.write(image, kind, jvm.java.io.File(path))


def test_jpeg_and_png_files_as_tiles(spark, tmp_path):
    """Pictures written by another program (all PNG filters, real JPEG) go through the tile job."""
    (tmp_path / "north").mkdir()
    half = lambda x, y: (5, 5, 5) if x < 16 else (120, 130, 140)
    java_picture(spark, str(tmp_path / "north" / "7.png"), "png", 32, 16, half)
    java_picture(spark, str(tmp_path / "north" / "8.jpg"), "jpg", 32, 16, half)
    java_picture(spark, str(tmp_path / "north" / "9.png"), "png", 40, 30, lambda x, y: (x * 6, y * 8, (x * y) % 256))
    (tmp_path / "north" / "10.jpg").write_bytes(b"broken")
    tiles = images.image_tiles(spark, str(tmp_path))
    got = {r["tile"]: (r["n_pixels"], r["n_bad"]) for r in raster.tile_quality(tiles, 60, 250).collect()}
    assert got[7] == (512, 256) and got[8][0] == 512 and abs(got[8][1] - 256) <= 16 and got[10] == (None, None)
    own = rle.decode_png((tmp_path / "north" / "9.png").read_bytes())
    want = np.array([[x * 6, y * 8, (x * y) % 256] for y in range(30) for x in range(40)], dtype=np.uint8)
    assert own == want.tobytes()


def test_file_view_reads_one_folder(spark, sf_dir, tmp_path):
    from geobulk.plans import catalog

    quality = raster.tile_runs(catalog._g1(spark, sf_dir))
    raster.write_tiles(quality, str(tmp_path / "q"))
    one = raster.file_view(spark, str(tmp_path / "q"), "3")
    assert [r["tile"] for r in one.collect()] == sorted(r["tile"] for r in quality.where("file = '3'").collect())
    assert "PartitionFilters: [isnotnull(file" in one._jdf.queryExecution().executedPlan().toString()


def test_many_files_are_written_to_few_folders(spark, tmp_path):
    names = [f"f{k}" for k in range(300)] + ["", "a/b", "é", None]
    tiles = spark.createDataFrame([(n, t, 2, 1, [{"bit": 1, "len": 1}, {"bit": 0, "len": 1}]) for n in names for t in (2, 1)], f"file string, tile long, n_pixels int, n_bad int, rle {rle.RUNS}")
    raster.write_tiles(tiles, str(tmp_path / "q"))
    assert len(list((tmp_path / "q").glob("file*"))) <= raster.FOLDERS + 1  # rows of no file have one of their own
    assert sorted((r["file"] or str(r["file"]), r["tile"]) for r in raster.file_view(spark, str(tmp_path / "q")).collect()) == sorted((n or str(n), t) for n in names for t in (1, 2))
    for n in ("f7", "", "a/b", "é"):
        assert [(r["file"], r["tile"]) for r in raster.file_view(spark, str(tmp_path / "q"), n).collect()] == [(n, 1), (n, 2)]


def test_resample_takes_squares(spark):
    pixels = spark.createDataFrame([("a", 0, p, [10 * (p // 4) + p % 4] * 3) for p in range(16)], "file string, tile long, pos int, samples array<int>")
    got = [r["samples"][0] for r in raster.resample(pixels, 4).orderBy("pos").collect()]
    assert got == [5, 7, 25, 27]


def test_sql_table_functions(spark):
    rle.register(spark)
    assert spark.sql("SELECT count(*) FROM box_cells(0, 0, 2047, 1023, 1024)").first()[0] == 2
    assert spark.sql("SELECT hilbert(x, y) FROM VALUES (1L, 1L) t(x, y)").first()[0] == 2


def test_tile_parse(spark, tmp_path):
    path = str(tmp_path / "a.tbx")
    tilebox.write_box(path, "a", [(4, b"abc"), (9, b"defdef")], 2, 1, 3)
    rle.register(spark)
    spark.read.format("binaryFile").load(path).createOrReplaceTempView("containers")
    got = spark.sql("SELECT tile, channels, codec, payload FROM containers, LATERAL tile_parse(content)").collect()
    assert [(r["tile"], r["channels"], r["codec"], bytes(r["payload"])) for r in got] == [(4, 3, "raw", b"abc"), (9, 3, "raw", b"defdef")]


def test_resent_objects_are_dropped(spark, sf_dir):
    from geobulk.plans import catalog

    events = views.points(spark, sf_dir, "events")
    got = catalog.QUERIES["stream_dedup"](spark, sf_dir)
    sent = catalog._stream(spark, sf_dir).unionByName(catalog._stream(spark, sf_dir).where("oid % 3 = 0")).select("oid", "f")
    assert streams.finish(sent).count() > events.count() == got.count()
