"""Worked examples and invariants of the spatial methods."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from geobulk.functions import curves
from geobulk.operators import insertion, metrics, packed, partitioner, sampling, search
from geobulk.sources import views


def grid(spark, side):
    return spark.range(side * side).select(F.col("id").alias("oid"), (F.col("id") % side).alias("x"), F.floor(F.col("id") / side).alias("y"))


@pytest.mark.parametrize("name", list(curves.CURVES))
def test_curves_are_bijective(spark, name):
    if name in ("sweep", "snake"):
        code = curves.sweep(F.col("x"), F.col("y"), 6, name == "snake")
    else:
        code = {"z": curves.z_order, "hilbert": curves.hilbert, "gray": curves.gray_order}[name](F.col("x"), F.col("y"), 6)
    codes = [r[0] for r in grid(spark, 64).select(code).collect()]
    assert sorted(codes) == list(range(4096))


def test_hilbert_neighbours_touch():
    x, y = np.meshgrid(np.arange(64), np.arange(64))
    d = curves.hilbert_numpy(x.ravel(), y.ravel(), 6)
    order = np.argsort(d)
    steps = np.abs(np.diff(x.ravel()[order])) + np.abs(np.diff(y.ravel()[order]))
    assert (steps == 1).all()


def test_decode_is_the_inverse(spark):
    p = spark.createDataFrame([(i, random.Random(i).randrange(1 << 31), random.Random(-i).randrange(1 << 31)) for i in range(200)], "oid long, x long, y long")
    x, y = curves.z_decode(curves.z_order(F.col("x"), F.col("y"), 31))
    assert p.where((x != F.col("x")) | (y != F.col("y"))).count() == 0


def test_quantization_policies(spark):
    p = spark.createDataFrame([(1, -1.0), (2, 0.0), (3, 5.0), (4, 10.0), (5, 11.0), (6, None)], "oid long, v double")
    assert [tuple(r) for r in curves.to_grid(p, {"v": (0.0, 10.0)}, 4).orderBy("oid").collect()] == [(2, 0), (3, 8), (4, 15)]
    assert [tuple(r) for r in curves.to_grid(p, {"v": (0.0, 10.0)}, 4, "clamp").orderBy("oid").collect()] == [(1, 0), (2, 0), (3, 8), (4, 15), (5, 15)]


def test_splitter_ranks():
    assert partitioner.ranks(1801, 7) == [257, 514, 771, 1029, 1286, 1543]
    assert partitioner.ranks(1801, 7, "fixed") == [257, 514, 771, 1028, 1285, 1542]
    assert partitioner.ranks(0, 4) == [] and partitioner.ranks(2, 4) == [1, 1, 1]


def test_boundaries_are_right_closed(spark):
    for limit in (256, 1):
        f = partitioner.Partitioner((10, 20, 20, 30), 5)
        z = spark.createDataFrame([(v,) for v in (0, 10, 11, 20, 21, 30, 31)], "z long")
        old, partitioner.CASE_LIMIT = partitioner.CASE_LIMIT, limit
        try:
            got = [r["f"] for r in f.assign(z).orderBy("z").collect()]
        finally:
            partitioner.CASE_LIMIT = old
        assert got == [1, 1, 2, 2, 4, 4, 5] == [f(v) for v in (0, 10, 11, 20, 21, 30, 31)]


def test_driver_and_cluster_fit_agree_and_persist(spark, sf_dir, tmp_path):
    p = views.points(spark, sf_dir, "orders").withColumn("z", curves.z_order(F.col("x"), F.col("y")))
    a = partitioner.fit_splitters(p, 16, mode="driver")
    assert a == partitioner.fit_splitters(p.repartition(7), 16, mode="distributed")
    a.save(spark, str(tmp_path / "f"))
    assert partitioner.Partitioner.load(spark, str(tmp_path / "f")) == a


def test_empty_and_small_samples(spark):
    none = spark.createDataFrame([], "z long, oid long")
    f = partitioner.fit_splitters(none, 8)
    assert f.splitters == () and f(5) == 1
    assert partitioner.fit_splitters(none, 8, mode="distributed").splitters == ()
    ties = spark.createDataFrame([(7, i) for i in range(10)], "z long, oid long")
    f = partitioner.fit_splitters(ties, 4)
    row = metrics.balance(f.assign(ties), 4).first()
    assert (row["parts"], row["empty_parts"], row["total"]) == (1, 3, 10)


def test_sixteen_points_make_four_quadrants(spark):
    p = grid(spark, 4).withColumn("z", curves.z_order(F.col("x"), F.col("y")))
    a = partitioner.fit_splitters(p, 4).assign(p)
    row = metrics.area_overlap(metrics.part_boxes(a)).first()
    assert (int(row["area"]), int(row["overlap"])) == (4, 0)


@pytest.mark.parametrize("method", ["pairs", "grid"])
def test_overlap_cases(spark, method):
    boxes = lambda rows: spark.createDataFrame(rows, "f int, xmin long, ymin long, xmax long, ymax long")
    value = lambda rows: int(metrics.overlap(boxes(rows), method=method, side=2).first()[0])
    assert value([(k, 0, 0, 2, 2) for k in range(3)]) == 12
    assert value([(1, 0, 0, 2, 2), (2, 2, 0, 4, 2)]) == 0
    assert value([(1, 0, 0, 9, 9), (2, 3, 3, 5, 8)]) == 10


def check_tree(nodes, entries, capacity, least):
    rows = [r.asDict() for r in nodes.collect()]
    by = {(r["part"], r["level"], r["node_id"]): r for r in rows}
    children = {}
    for e in entries.collect():
        children.setdefault((e["part"], 1, e["leaf_id"]), []).append((e["x"], e["y"], e["x"], e["y"], 1))
    for r in rows:
        if r["parent_id"] is not None:
            children.setdefault((r["part"], r["level"] + 1, r["parent_id"]), []).append((r["xmin"], r["ymin"], r["xmax"], r["ymax"], r["n_objects"]))
    assert set(children) == set(by)
    for key, r in by.items():
        own = children[key]
        assert (r["xmin"], r["ymin"], r["xmax"], r["ymax"]) == (min(c[0] for c in own), min(c[1] for c in own), max(c[2] for c in own), max(c[3] for c in own))
        assert r["n_children"] == len(own) <= capacity and r["n_objects"] == sum(c[4] for c in own)
        assert r["parent_id"] is None or len(own) >= least
    return rows


@pytest.mark.parametrize("split", ["quadratic", "linear"])
@pytest.mark.parametrize("order", ["input", "curve", "random"])
def test_insertion_tree(spark, sf_dir, split, order):
    p = views.points(spark, sf_dir, "events").withColumn("z", curves.z_order(F.col("x"), F.col("y")))
    f = partitioner.fit_splitters(p, 4)
    index = insertion.build_insertion(f.assign(p), 4, 16, 6, split, order)
    rows = check_tree(index.nodes, index.entries, 16, 6)
    assert sum(r["n_objects"] for r in rows if r["parent_id"] is None) == 1000
    for box in ((0, 0, 65535, 65535), (20000, 0, 40000, 4000), (70000, 0, 80000, 10), (100, 100, 100, 100)):
        want = {r["oid"] for r in search.scan_range(p, box).collect()}
        assert {r["oid"] for r in search.range_query(index, box).collect()} == want


def test_packed_tree_store_and_search(spark, sf_dir, tmp_path):
    p = views.points(spark, sf_dir, "orders").withColumn("z", curves.z_order(F.col("x"), F.col("y")))
    f = partitioner.fit_splitters(p, 8)
    index = packed.build_packed(f.assign(p), 16, f)
    check_tree(index.nodes, index.entries, 16, 1)
    packed.save(index, str(tmp_path / "tree"))
    again = packed.load(spark, str(tmp_path / "tree"), 16)
    assert again.f == f and again.nodes.exceptAll(index.nodes).count() == 0
    for box in ((5000, 5000, 30000, 30000), (0, 0, 0, 0)):
        want = sorted(r["oid"] for r in search.scan_range(p, box).collect())
        assert sorted(r["oid"] for r in search.range_query(again, box).collect()) == want
        assert search.range_count(again, box).first()[0] == len(want)
    for x, y in ((0, 0), (30000, 30000), (65535, 1)):
        assert [tuple(r) for r in search.knn(again, x, y, 7).collect()] == [tuple(r) for r in search.scan_knn(p, x, y, 7).collect()]


def test_consolidation_levels(spark):
    rows = [(k, k * 10, k * 10) for k in range(65)]
    p = spark.createDataFrame(rows, "oid long, x long, y long").withColumn("z", F.col("oid")).withColumn("f", (F.col("oid") + 1).cast("int"))
    whole = packed.consolidate(packed.build_packed(p, 8).nodes, 8, 65)
    added = {r["level"]: r["n"] for r in whole.where("part = 0").groupBy("level").agg(F.count("*").alias("n")).collect()}
    assert added == {2: 9, 3: 2, 4: 1}
    root = whole.where("part = 0 AND parent_id IS NULL").first()
    assert (root["xmin"], root["xmax"], root["n_objects"]) == (0, 640, 65)


def test_padding_makes_heights_equal(spark):
    p = spark.createDataFrame([(k, k, k, k, 1 if k < 3 else 2) for k in range(40)], "oid long, x long, y long, z long, f int")
    padded = packed.pad_heights(packed.build_packed(p, 4).nodes)
    tops = {r["part"]: r["level"] for r in packed.subtree_roots(padded).collect()}
    assert len(set(tops.values())) == 1


def test_samples(spark, sf_dir):
    p = views.points(spark, sf_dir, "lineitem")
    got = sampling.sample_per_split(p.repartition(4), 400, 4)
    assert got.count() == 400 and got.distinct().count() == got.count()
    assert sampling.size_for_error(64, 0.01) == 630000
    assert 0 < sampling.sample_for_error(p, 8, 0.1, 6000).count() < 2000


def test_published_gains(spark, sf_dir):
    from geobulk.plans import catalog

    published = spark.createDataFrame(list(catalog.BUILD_TIMES), "data string, r int, total double")
    got = {(r["data"], r["r"]): r["gain"] for r in metrics.gains(published).collect()}
    assert got["B", 8] == 50.3 and got["B", 16] == 62.1 and got["A", 2] is None


def test_gains_come_from_the_tables(spark, sf_dir):
    from geobulk.plans import catalog, oracles

    from .oracle import duck, same

    made = catalog.QUERIES["gain_per_doubling"](spark, sf_dir)
    assert made.inputFiles() and made.count() == 11
    same(made, duck(sf_dir).sql(oracles.ORACLES["gain_per_doubling"]))


def test_code_ranges_cover(spark):
    for box in ((3, 5, 17, 29), (0, 0, 65535, 65535), (9, 9, 9, 9)):
        ranges = search.z_cover(box, max_ranges=8)
        assert len(ranges) <= 8
        for x, y in ((box[0], box[1]), (box[2], box[3]), (box[0], box[3])):
            z = sum((x >> k & 1) << 2 * k | (y >> k & 1) << 2 * k + 1 for k in range(16))
            assert any(lo <= z <= hi for lo, hi in ranges)


def test_plans_have_no_product_and_prune_columns(spark, sf_dir):
    p = views.points(spark, sf_dir, "lineitem").withColumn("z", curves.z_order(F.col("x"), F.col("y")))
    text = partitioner.fit_splitters(p, 8).assign(p)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in text and "Window" not in text and "l_quantity" not in text.split("ReadSchema")[-1]


def test_csv_rejects(spark, tmp_path):
    path = tmp_path / "points.csv"
    path.write_text("1,2.5,3.5\n2,7\n3,x,1\n4,1,1\n")
    good, bad = views.csv_points(spark, str(path))
    assert sorted(r["oid"] for r in good.collect()) == [1, 4] and good.count() + bad.count() == 4
