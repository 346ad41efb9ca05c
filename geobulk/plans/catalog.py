"""Query catalogue of the spatial and raster methods: name -> callable of (spark, sf_dir)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import curves, rle
from ..operators import bulk, insertion, metrics, packed, partitioner, raster, sampling, search
from ..sources import views
from ..streaming import streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
RATE = 0.03
BOX = (16000, 16000, 30000, 40000)
SMALL_BOX = (30000, 30000, 34000, 36000)
BLOCK = 16_384
#: Published build times (minutes) and the totals they give, for the test of gains: set, partitions, total.
BUILD_TIMES = (
    ("A", 2, 25.15), ("A", 4, 11.98), ("A", 8, 8.03), ("A", 16, 3.97), ("A", 32, 3.07), ("A", 64, 2.67),
    ("B", 4, 53.88), ("B", 8, 26.80), ("B", 16, 10.15), ("B", 32, 5.90), ("B", 64, 4.25),
)


def query(name: str):
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        return f

    return keep


def coded(spark: SparkSession, d: str, view: str, curve: str = "z") -> DataFrame:
    """Points of a view with the code of a curve."""
    return views.points(spark, d, view).withColumn("z", curves.curve(curve)(F.col("x"), F.col("y")))


def fitted(points: DataFrame, r: int, rate: float = RATE, stride: str = "proportional", mode: str = "auto") -> partitioner.Partitioner:
    return partitioner.fit_splitters(sampling.sample_hash(points, rate).select("z", "oid"), r, stride, mode)


def assigned(spark: SparkSession, d: str, view: str, r: int, curve: str = "z", rate: float = RATE) -> DataFrame:
    points = coded(spark, d, view, curve)
    return fitted(points, r, rate).assign(points)


def built(spark: SparkSession, d: str, view: str, r: int, capacity: int = 64, tiles: bool = False) -> packed.RTreeIndex:
    points = coded(spark, d, view)
    f = fitted(points, r)
    return packed.build_packed(f.assign(points), capacity, f, tiles)


def kept(index: packed.RTreeIndex) -> packed.RTreeIndex:
    """The index with its node table held in the executors' storage: joining the trees reads it several times."""
    return packed.RTreeIndex(index.nodes.persist(), index.entries, index.f, index.capacity)


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Learn f, bulk-load eight packed trees, join them, and summarise shape and quality."""
    return bulk.bulk_load(views.points(spark, d, "lineitem"), 8).summary()


QUERIES["bulk_load_summary_lineitem_r8"] = flagship

# Curves
for _name, _view, _curve in (("z_order_lineitem", "lineitem", "z"), ("z_order_events", "events", "z"), ("hilbert_lineitem", "lineitem", "hilbert"), ("gray_events", "events", "gray"), ("sweep_orders", "orders", "sweep"), ("snake_orders", "orders", "snake")):
    QUERIES[_name] = lambda s, d, v=_view, c=_curve: coded(s, d, v, c).select("oid", "x", "y", "z")


@query("hilbert_arrow_orders")
def _(s, d):
    p = views.points(s, d, "orders")
    return p.select("oid", curves.hilbert_arrow("x", "y").alias("z"))


@query("z_order_nd_embeddings")
def _(s, d):
    axes = [F.floor((F.col("embedding")[k].cast("double") + 1) * 32768).cast("long") for k in range(3)]
    return views.table(s, d, "embeddings").select(F.col("vec_id").alias("oid"), curves.z_order_nd(axes, 16).alias("z"))


@query("z_decode_roundtrip")
def _(s, d):
    p = coded(s, d, "orders")
    x, y = curves.z_decode(F.col("z"))
    return p.select("oid", x.alias("dx"), y.alias("dy"), ((x == F.col("x")) & (y == F.col("y"))).alias("same"))


@query("grid_quantize_customer")
def _(s, d):
    t = views.table(s, d, "customer").select(F.col("c_custkey").alias("oid"), F.col("c_acctbal").alias("v"))
    return curves.to_grid(t, {"v": (0.0, 8192.0)}, 13).select("oid", "v")


@query("grid_clamp_customer")
def _(s, d):
    t = views.table(s, d, "customer").select(F.col("c_custkey").alias("oid"), F.col("c_acctbal").alias("v"))
    return curves.to_grid(t, {"v": (0.0, 8192.0)}, 13, "clamp").select("oid", "v")


# Samples
QUERIES["sample_hash_lineitem"] = lambda s, d: sampling.sample_hash(coded(s, d, "lineitem")).select("oid", "z")
QUERIES["sample_systematic_events"] = lambda s, d: sampling.sample_systematic(coded(s, d, "events"), 33).select("oid", "z")
QUERIES["sample_rate_bernoulli"] = lambda s, d: sampling.sample_rate(coded(s, d, "lineitem")).select("oid", "z")
QUERIES["sample_per_split_reservoir"] = lambda s, d: sampling.sample_per_split(coded(s, d, "lineitem").select("oid", "z"), 800, 8)
QUERIES["sample_for_error_r16"] = lambda s, d: sampling.sample_for_error(coded(s, d, "lineitem").select("oid", "z"), 16, 0.1, 60000)


@query("sample_rate_ablation")
def _(s, d):
    points = coded(s, d, "lineitem")
    rates = ((1, 0.001), (10, 0.01), (30, 0.03), (100, 0.1), (1000, 1.0))
    return _union([metrics.balance(fitted(points, 8, rate).assign(points), 8).withColumn("rate_per_mille", F.lit(k)) for k, rate in rates])


# f
def _splitters(view: str, r: int, stride: str = "proportional", mode: str = "auto") -> Query:
    return lambda s, d: fitted(coded(s, d, view), r, stride=stride, mode=mode).frame(s)


QUERIES["splitters_lineitem_r8"] = _splitters("lineitem", 8)
QUERIES["splitters_events_r64"] = _splitters("events", 64)
QUERIES["splitters_fixed_stride_r7"] = _splitters("lineitem", 7, "fixed")
QUERIES["splitters_distributed_r16"] = _splitters("lineitem", 16, mode="distributed")
QUERIES["splitters_sketch_r8"] = _splitters("lineitem", 8, mode="sketch")
QUERIES["assign_lineitem_r8"] = lambda s, d: assigned(s, d, "lineitem", 8).select("oid", "z", "f")
QUERIES["assign_events_r64"] = lambda s, d: assigned(s, d, "events", 64).select("oid", "z", "f")
QUERIES["assign_search_r300"] = lambda s, d: assigned(s, d, "lineitem", 300).select("oid", "z", "f")
QUERIES["assign_ties_customer"] = lambda s, d: assigned(s, d, "customer", 8, rate=1.0).select("oid", "z", "f")
QUERIES["assign_single_partition"] = lambda s, d: assigned(s, d, "orders", 1).select("oid", "z", "f")
QUERIES["assign_hash_r8"] = lambda s, d: partitioner.assign_hash(coded(s, d, "lineitem"), 8).select("oid", "f")
QUERIES["assign_grid_r16"] = lambda s, d: partitioner.assign_grid(coded(s, d, "lineitem"), 4).select("oid", "f")
QUERIES["assign_equal_width_r8"] = lambda s, d: partitioner.assign_equal_width(coded(s, d, "events"), 8).select("oid", "f")
QUERIES["assign_exact_quantile_r8"] = lambda s, d: assigned(s, d, "orders", 8, rate=1.0).select("oid", "z", "f")


@query("splitter_error_lineitem")
def _(s, d):
    points = coded(s, d, "lineitem")
    return partitioner.splitter_error(points, fitted(points, 8), points.count())


@query("balance_drift_orders")
def _(s, d):
    old = fitted(coded(s, d, "lineitem"), 8)
    new = coded(s, d, "orders")
    return partitioner.balance_drift(old, new, new.count())


@query("assign_range_engine_r8")
def _(s, d):
    return metrics.balance(partitioner.assign_range(coded(s, d, "lineitem"), 8), 8)


# Balance and top-level quality
def _by_r(view: str, rs: tuple[int, ...], measure) -> Query:
    """A measure of all settings of R: one sort of the sample, one pass over the points."""

    def run(s: SparkSession, d: str) -> DataFrame:
        points = coded(s, d, view)
        return measure(partitioner.boxes_by_r(points, partitioner.fit_many(sampling.sample_hash(points, RATE).select("z", "oid"), rs)))

    return run


def _top(a: DataFrame, r: int) -> DataFrame:
    return metrics.area_overlap(metrics.part_boxes(a)).select(F.lit(r).alias("r"), "area", "overlap")


R_A, R_B = (2, 4, 8, 16, 32, 64), (4, 8, 16, 32, 64)
QUERIES["balance_lineitem_by_r"] = _by_r("lineitem", R_A, metrics.balance_by_r)
QUERIES["balance_events_by_r"] = _by_r("events", R_B, metrics.balance_by_r)
QUERIES["balance_empty_embeddings_r64"] = _by_r("embeddings", (64,), metrics.balance_by_r)
QUERIES["area_overlap_lineitem_by_r"] = _by_r("lineitem", R_A, metrics.area_overlap_by_r)
QUERIES["area_overlap_events_by_r"] = _by_r("events", R_B, metrics.area_overlap_by_r)


@query("balance_hash_vs_curve")
def _(s, d):
    points = coded(s, d, "events")
    ways = (("curve", fitted(points, 8).assign(points)), ("hash", partitioner.assign_hash(points, 8)), ("width", partitioner.assign_equal_width(points, 8)))
    return _union([metrics.balance(a, 8).withColumn("way", F.lit(w)) for w, a in ways])


@query("area_overlap_baselines_r16")
def _(s, d):
    points = coded(s, d, "events")
    ways = (("curve", fitted(points, 16).assign(points)), ("hash", partitioner.assign_hash(points, 16)), ("grid", partitioner.assign_grid(points, 4)), ("width", partitioner.assign_equal_width(points, 16)))
    return _union([_top(a, 16).withColumn("way", F.lit(w)) for w, a in ways])


@query("area_overlap_curves")
def _(s, d):
    return _union([_top(assigned(s, d, "lineitem", 16, c), 16).withColumn("curve", F.lit(c)) for c in ("z", "hilbert", "gray", "sweep", "snake")])


@query("overlap_grid_join_r64")
def _(s, d):
    return metrics.overlap(metrics.part_boxes(assigned(s, d, "lineitem", 64)), method="grid")


@query("area_sqmi_lineitem")
def _(s, d):
    a = views.lat_lon(assigned(s, d, "lineitem", 8))
    boxes = a.groupBy("f").agg(F.min("lat").alias("lat_lo"), F.max("lat").alias("lat_hi"), F.min("lon").alias("lon_lo"), F.max("lon").alias("lon_hi"))
    return metrics.square_miles(boxes).select("f", F.round("sqmi", 3).alias("spherical")).join(metrics.square_miles(boxes, "planar").select("f", F.round("sqmi", 3).alias("planar")), "f")


QUERIES["dead_space_lineitem"] = lambda s, d: metrics.dead_space(assigned(s, d, "lineitem", 8))
QUERIES["colocation_orders"] = lambda s, d: metrics.colocation(assigned(s, d, "orders", 8), 256)
QUERIES["colocation_hash_orders"] = lambda s, d: metrics.colocation(partitioner.assign_hash(coded(s, d, "orders"), 8), 256)


@query("gain_per_doubling")
def _(s, d):
    """What each doubling of R takes off the largest partition, which a parallel build waits for: set A lineitem, set B events."""
    sets = (("A", "balance_lineitem_by_r"), ("B", "balance_events_by_r"))
    return metrics.gains(_union([QUERIES[name](s, d).select(F.lit(data).alias("data"), "r", F.col("most").cast("double").alias("total")) for data, name in sets]))


# Trees
NODE = list(packed.NODE)
QUERIES["packed_leaves_lineitem_r4"] = lambda s, d: built(s, d, "lineitem", 4).nodes.where("level = 1").select(*NODE)
QUERIES["packed_entries_orders_r8"] = lambda s, d: built(s, d, "orders", 8).entries.select("part", "leaf_id", "slot", "oid")
QUERIES["packed_nodes_lineitem_r8"] = lambda s, d: built(s, d, "lineitem", 8).nodes.select(*NODE)
QUERIES["packed_nodes_events_r8"] = lambda s, d: built(s, d, "events", 8).nodes.select(*NODE)
QUERIES["str_nodes_orders"] = lambda s, d: built(s, d, "orders", 4, tiles=True).nodes.select(*NODE)
QUERIES["subtree_roots_lineitem_r16"] = lambda s, d: packed.subtree_roots(built(s, d, "lineitem", 16).nodes).select(*NODE)
QUERIES["single_process_packed"] = lambda s, d: built(s, d, "orders", 1).nodes.select(*NODE)
QUERIES["area_overlap_all_levels"] = lambda s, d: metrics.level_measures(built(s, d, "lineitem", 8).nodes)


@query("consolidated_single_root")
def _(s, d):
    return packed.consolidate(kept(built(s, d, "lineitem", 8)).nodes, 64, 8).where("part = 0 OR level = 3").select(*NODE)


@query("consolidated_extra_level")
def _(s, d):
    return packed.consolidate(kept(built(s, d, "lineitem", 64, 8)).nodes, 8, 64).where("part = 0").select(*NODE)


@query("node_height_counts")
def _(s, d):
    return _union([metrics.shape(packed.consolidate(kept(built(s, d, "lineitem", r)).nodes, 64, r)).withColumn("r", F.lit(r)) for r in (2, 8, 64)])


@query("mbr_wkt_lineitem_r8")
def _(s, d):
    return metrics.mbr_wkt(packed.consolidate(kept(built(s, d, "lineitem", 8)).nodes, 64, 8)).where("level = 3")


def _insertion(s, d, view, r, split, order="input"):
    return insertion.build_insertion(assigned(s, d, view, r), r, 32, 12, split, order)


QUERIES["insertion_quadratic_orders"] = lambda s, d: _insertion(s, d, "orders", 8, "quadratic").nodes
QUERIES["insertion_linear_orders"] = lambda s, d: _insertion(s, d, "orders", 8, "linear").nodes
QUERIES["single_process_insertion_events"] = lambda s, d: insertion.build_single(coded(s, d, "events"), 100, 40).nodes


@query("insertion_order_quality_orders")
def _(s, d):
    """Top-level area and overlap of the single build by order of insertion, against four partitions."""
    out = []
    for order in ("input", "curve", "random"):
        nodes = insertion.build_single(coded(s, d, "orders"), 100, 40, "linear", order).nodes
        top = nodes.withColumn("top", F.expr("max(level) OVER ()")).where("level = top - 1").withColumn("f", F.col("node_id"))
        out.append(metrics.area_overlap(top).withColumn("way", F.lit(f"single-{order}")))
    out.append(metrics.area_overlap(metrics.part_boxes(assigned(s, d, "orders", 4))).withColumn("way", F.lit("curve-4")))
    return _union(out)


@query("insertion_total_objects")
def _(s, d):
    """Objects, leaves' objects and bounding rectangles of the insertion trees by part."""
    nodes = _insertion(s, d, "orders", 8, "quadratic").nodes
    roots = packed.subtree_roots(nodes)
    return roots.select("part", "n_objects", "xmin", "ymin", "xmax", "ymax")


# Search
QUERIES["range_query_lineitem"] = lambda s, d: search.range_query(built(s, d, "lineitem", 8), BOX).select("oid", "x", "y")
QUERIES["range_scan_lineitem"] = lambda s, d: search.scan_range(views.points(s, d, "lineitem"), BOX).select("oid", "x", "y")
QUERIES["range_query_insertion_orders"] = lambda s, d: search.range_query(_insertion(s, d, "orders", 8, "linear"), BOX).select("oid", "x", "y")
QUERIES["range_count_lineitem"] = lambda s, d: search.range_count(built(s, d, "lineitem", 8), BOX)
QUERIES["knn_orders"] = lambda s, d: search.knn(built(s, d, "orders", 8), 20000, 30000, 25)
QUERIES["knn_scan_orders"] = lambda s, d: search.scan_knn(views.points(s, d, "orders"), 20000, 30000, 25)
QUERIES["search_cost_nodes"] = lambda s, d: search.hit_nodes(built(s, d, "lineitem", 8).nodes, SMALL_BOX).groupBy("level").agg(F.count(F.lit(1)).alias("visited"))
QUERIES["z_cover_scan"] = lambda s, d: search.z_scan(coded(s, d, "lineitem"), SMALL_BOX).select("oid", "x", "y")


@query("search_descend_frontier")
def _(s, d):
    index = kept(built(s, d, "lineitem", 8))
    return search.descend(index, SMALL_BOX, int(index.nodes.agg(F.max("level")).first()[0]))


@query("point_query_orders")
def _(s, d):
    first = views.points(s, d, "orders").orderBy("oid").first()
    return search.point_query(built(s, d, "orders", 8), first["x"], first["y"]).select("oid", "x", "y")


def _boxes(s: SparkSession, d: str) -> DataFrame:
    """A hundred boxes from the keys of nations and regions."""
    n = views.table(s, d, "nation").select("n_nationkey", "n_regionkey")
    k = n.select((F.col("n_nationkey") * 4).alias("b"), "n_regionkey").withColumn("i", F.explode(F.array(*[F.lit(i) for i in range(4)])))
    bid = (F.col("b") + F.col("i")).cast("long")
    x, y = (bid * 7919) % 60000, (bid * 104729) % 60000
    return k.select(bid.alias("bid"), x.alias("bx0"), y.alias("by0"), (x + 1000 + F.col("n_regionkey") * 700).alias("bx1"), (y + 1500 + F.col("n_regionkey") * 500).alias("by1"))


QUERIES["range_join_boxes"] = lambda s, d: search.range_sums(_boxes(s, d), views.points(s, d, "lineitem"))
QUERIES["points_outside_boxes_anti"] = lambda s, d: search.outside(_boxes(s, d), views.points(s, d, "orders")).select("oid")
QUERIES["eps_join_customer_supplier"] = lambda s, d: search.eps_join(views.points(s, d, "customer"), views.points(s, d, "supplier"), 300)
QUERIES["knn_batch_supplier"] = lambda s, d: search.knn_batch(views.points(s, d, "supplier").select(F.col("oid").alias("qid"), F.col("x").alias("qx"), F.col("y").alias("qy")), views.points(s, d, "customer"), 3)

# Raster
LO, HI = 102, 153
#: Pixels of a row of a tile of the pixel view.
TILE_WIDTH = 8


def _g1(s: SparkSession, d: str, side: str = "both") -> DataFrame:
    return raster.pixel_bits(views.pixels_lineitem(s, d), LO, HI, side)


def _text_rle(q: DataFrame) -> DataFrame:
    return q.select("file", "tile", F.col("n_pixels").cast("long").alias("n_pixels"), F.col("n_bad").cast("long").alias("n_bad"), F.concat_ws(",", F.transform("rle", lambda r: F.concat_ws(":", r["bit"], r["len"]))).alias("rle"))


QUERIES["pixel_bad_lineitem"] = lambda s, d: _g1(s, d)
QUERIES["pixel_bad_low_only"] = lambda s, d: _g1(s, d, "low").groupBy("file").agg(F.sum("bit").alias("n_bad"))
QUERIES["pixel_bad_high_only"] = lambda s, d: _g1(s, d, "high").groupBy("file").agg(F.sum("bit").alias("n_bad"))
QUERIES["pixel_bad_per_channel"] = lambda s, d: views.pixels_lineitem(s, d).groupBy("file").agg(F.sum(raster.bad_pixel_channels(F.col("samples"), [102, 80, 120], [153, 180, 140]).cast("long")).alias("n_bad"))
QUERIES["tile_quality_lineitem"] = lambda s, d: _text_rle(raster.tile_runs(_g1(s, d)))
QUERIES["tile_quality_documents"] = lambda s, d: _text_rle(raster.tile_quality(views.tiles(s, d, "documents"), 98, 114))
QUERIES["tile_quality_embeddings"] = lambda s, d: _text_rle(raster.tile_quality(views.tiles(s, d, "embeddings"), 120, 136))
QUERIES["tile_quality_pages"] = lambda s, d: _text_rle(raster.tile_quality(views.tiles(s, d, "pages"), 48, 120))
QUERIES["tile_quality_events_daily"] = lambda s, d: _text_rle(raster.tile_runs(raster.pixel_bits(views.pixels_events(s, d), 2, 200)))
QUERIES["rle_runs_lineitem"] = lambda s, d: raster.runs_of_bits(_g1(s, d)).select("file", "tile", "run", "bit", "len")


@query("rle_popcount_documents")
def _(s, d):
    q = raster.tile_quality(views.tiles(s, d, "documents"), 98, 114)
    return q.select("file", "tile", rle.rle_popcount(F.col("rle")).alias("ones"), rle.rle_length(F.col("rle")).alias("pixels"))


@query("rle_roundtrip_embeddings")
def _(s, d):
    q = raster.tile_quality(views.tiles(s, d, "embeddings"), 120, 136)
    bits = rle.rle_decode(F.col("rle"))
    return q.select("file", "tile", F.array_join(bits, "").alias("bits"), (rle.rle_unpack(rle.rle_pack(bits)) == bits).alias("same"), rle.rle_bit(F.col("rle"), F.lit(5)).alias("bit5"))


QUERIES["file_bitmap_lineitem"] = lambda s, d: raster.merge_files(raster.runs_of_bits(_g1(s, d))).select("file", "run", "bit", "len")
QUERIES["file_bitmap_raster_layout"] = lambda s, d: raster.merge_raster(_g1(s, d), 4, 5).select("file", "run", "bit", "len")
QUERIES["quality_stats_lineitem"] = lambda s, d: raster.quality_stats(raster.tile_runs(_g1(s, d)))


def _doc_sizes(s: SparkSession, d: str) -> DataFrame:
    return views.tiles(s, d, "documents").select("file", "tile", F.octet_length("payload").cast("long").alias("size"))


QUERIES["split_plan_documents"] = lambda s, d: raster.plan_splits(_doc_sizes(s, d), BLOCK)
QUERIES["split_plan_fixed_baseline"] = lambda s, d: raster.plan_splits_fixed(_doc_sizes(s, d), BLOCK)
QUERIES["split_stats_documents"] = lambda s, d: raster.split_stats(raster.plan_splits(_doc_sizes(s, d), BLOCK), BLOCK)
QUERIES["blank_tiles"] = lambda s, d: raster.tile_runs(raster.pixel_bits(views.pixels_events(s, d), 2, 200)).where("n_bad = n_pixels").select("file", "tile", "n_pixels")
QUERIES["blank_groups"] = lambda s, d: raster.blank_groups(raster.tile_runs(_g1(s, d)), 4, 18)
QUERIES["best_source_tile"] = lambda s, d: raster.best_source(raster.tile_runs(_g1(s, d)))
QUERIES["resample_lineitem"] = lambda s, d: raster.resample(views.pixels_lineitem(s, d), TILE_WIDTH).select("file", "tile", "pos", F.array_join("samples", ",").alias("samples"))
QUERIES["top_bad_tiles"] = lambda s, d: raster.tile_runs(_g1(s, d)).select("file", "tile", "n_bad").orderBy(F.desc("n_bad"), "file", "tile").limit(20)
QUERIES["files_per_reducer"] = lambda s, d: raster.files_per_reducer(_doc_sizes(s, d), 8)


def _flags(s, d):
    return views.pixels_lineitem(s, d).select("l_returnflag", "l_linestatus", raster.bad_pixel(F.col("samples"), LO, HI).cast("long").alias("bad"))


QUERIES["quality_rollup"] = lambda s, d: raster.pixel_bits(views.pixels_lineitem(s, d), LO, HI).rollup("file", "tile").agg(F.count(F.lit(1)).alias("n_pixels"), F.sum("bit").alias("n_bad"))
QUERIES["quality_cube"] = lambda s, d: _flags(s, d).cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n_pixels"), F.sum("bad").alias("n_bad"))


@query("rle_vs_raw_bytes")
def _(s, d):
    stats = raster.quality_stats(raster.tile_quality(views.tiles(s, d, "documents"), 98, 114))
    return stats.select("file", "raw_bytes", "rle_bytes", F.floor(F.col("rle_bytes") * 1000 / F.col("raw_bytes")).cast("long").alias("per_mille"))


@query("sql_functions_lineitem")
def _(s, d):
    """The registered SQL forms of the code and of the pixel test."""
    rle.register(s)
    views.points(s, d, "lineitem").createOrReplaceTempView("geobulk_points")
    return s.sql("SELECT z_order(x, y) % 97 AS bucket, count(*) AS n FROM geobulk_points GROUP BY ALL")


@query("tile_quality_png_documents")
def _(s, d):
    """The documents' tiles as pictures: decoded, tested and coded like raw ones."""
    t = views.tiles(s, d, "documents")
    full = F.octet_length("payload") >= F.col("channels")
    pictures = t.withColumn("codec", F.when(full, F.lit("png")).otherwise(F.lit("raw"))).withColumn("payload", F.when(full, rle.png_of("payload", "channels")).otherwise(F.col("payload")))
    return _text_rle(raster.tile_quality(pictures, 98, 114))


@query("file_view_lineitem")
def _(s, d):
    """Tile rows written by file without a shuffle, and the view of all files on them."""
    path = streams.scratch(s, "tiles")
    raster.write_tiles(raster.tile_runs(_g1(s, d)), path)
    return raster.file_view(s, path).select("file", "tile", F.col("n_pixels").cast("long").alias("n_pixels"), F.col("n_bad").cast("long").alias("n_bad"))


QUERIES["blank_runs_events"] = lambda s, d: raster.blank_runs(raster.tile_runs(raster.pixel_bits(views.pixels_events(s, d), 2, 200)), 1)
QUERIES["file_pixels_bitmap"] = lambda s, d: _g1(s, d).where("bit = 1").groupBy("file", F.bitmap_bucket_number("pos").alias("bucket")).agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("pos"))).alias("n_places")).groupBy("file").agg(F.sum("n_places").alias("n_places"))


@query("rejected_points")
def _(s, d):
    return _union([views.rejected(s, d, v) for v in ("lineitem", "events", "orders", "embeddings", "customer", "supplier")])


@query("sample_strata_orders")
def _(s, d):
    p = coded(s, d, "orders").withColumn("stratum", F.col("oid") % 3)
    return sampling.sample_strata(p, "stratum", {0: 0.1, 2: 0.5}).select("oid", "stratum")


@query("bulk_load_insertion_orders")
def _(s, d):
    """The same load with trees grown by insertion: what holds of any such tree, objects, top-level area and overlap."""
    loaded = bulk.bulk_load(views.points(s, d, "orders"), 8, builder="insertion", capacity=32)
    return loaded.summary().select("n_objects", "area", "overlap")


@query("search_boxes_by_builder")
def _(s, d):
    """A hundred boxes on trees of three builders: how many objects each finds."""
    points = coded(s, d, "orders")
    f = fitted(points, 8)
    trees = {"packed": packed.build_packed(f.assign(points), 64, f), "insertion": insertion.build_insertion(f.assign(points), 8, 64, 25, "linear"), "single": insertion.build_single(points, 64, 25, "linear")}
    return _union([search.batch_search(t, _boxes(s, d)).select(F.lit(name).alias("builder"), "bid", "n") for name, t in trees.items()])


@query("search_leaves_by_builder")
def _(s, d):
    """Leaves that the hundred boxes visit, by builder: the cost that a tree's quality decides."""
    points = coded(s, d, "orders")
    f = fitted(points, 8)
    trees = {"packed": packed.build_packed(f.assign(points), 64, f), "insertion": insertion.build_insertion(f.assign(points), 8, 64, 25, "linear"), "single": insertion.build_single(points, 64, 25, "linear")}
    return _union([search.batch_search(t, _boxes(s, d)).agg(F.sum("n_leaves").alias("n_leaves"), F.sum("n").alias("n")).withColumn("builder", F.lit(name)) for name, t in trees.items()])


@query("insertion_bounds_hold")
def _(s, d):
    """Nodes of the insertion trees whose rectangle is not that of their children, or whose counts do not add up: none."""
    index = _insertion(s, d, "orders", 8, "quadratic")
    n = index.nodes
    below = n.where("parent_id IS NOT NULL").groupBy("part", (F.col("level") + 1).alias("level"), F.col("parent_id").alias("node_id"))
    objects = index.entries.groupBy("part", F.lit(1).alias("level"), F.col("leaf_id").alias("node_id"))
    sums = lambda g, x0, y0, x1, y1, c: g.agg(F.min(x0).alias("a"), F.min(y0).alias("b"), F.max(x1).alias("c"), F.max(y1).alias("e"), F.count(F.lit(1)).alias("k"), F.sum(c).alias("m"))
    want = sums(below, "xmin", "ymin", "xmax", "ymax", F.col("n_objects")).unionByName(sums(objects, "x", "y", "x", "y", F.lit(1)))
    same = (F.col("a") == F.col("xmin")) & (F.col("b") == F.col("ymin")) & (F.col("c") == F.col("xmax")) & (F.col("e") == F.col("ymax")) & (F.col("k") == F.col("n_children")) & (F.col("m") == F.col("n_objects"))
    return n.join(want, ["part", "level", "node_id"], "left").agg(F.count_if(~F.coalesce(same, F.lit(False))).alias("n_broken"), F.sum(F.when(F.col("level") == 1, F.col("n_objects"))).alias("n_objects"))


@query("asof_codes_orders")
def _(s, d):
    """For every supplier the order with the greatest code up to its own: one sort of both, no join."""
    right = coded(s, d, "orders").select("z", F.lit(0).alias("side"), "oid")
    left = coded(s, d, "supplier").select("z", F.lit(1).alias("side"), "oid")
    both = right.unionByName(left).withColumn("bucket", F.floor(F.col("z") / (1 << 26)))
    # Inside a range of codes by a window; what a range begins without comes from the last order of the ranges before it.
    last = both.where("side = 0").groupBy("bucket").agg(F.max(F.struct("z", "oid")).alias("m"))
    before = last.select((F.col("bucket") + 1).alias("from"), "m")
    edge = before.withColumn("to", F.coalesce(F.lead("from").over(Window.orderBy("from")), F.lit(1 << 7).cast("long"))).withColumn("bucket", F.explode(F.sequence(F.col("from"), F.greatest(F.col("from"), F.col("to") - 1)))).groupBy("bucket").agg(F.max("m").alias("m"))
    own = Window.partitionBy("bucket").orderBy("z", "side", "oid").rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumn("here", F.last(F.when(F.col("side") == 0, F.struct("z", "oid")), True).over(own)).where("side = 1")
    found = seen.join(F.broadcast(edge), "bucket", "left").withColumn("best", F.coalesce("here", "m"))
    return found.select("oid", F.col("best.z").alias("order_z"), F.col("best.oid").alias("order_oid"))


@query("set_operations_hits")
def _(s, d):
    """Cells that hold orders and customers, orders alone, and customers alone."""
    cell = lambda v: views.points(s, d, v).select(F.floor(F.col("x") / 1024).alias("gx"), F.floor(F.col("y") / 1024).alias("gy"))
    a, b = cell("orders"), cell("customer")
    return _union([df.agg(F.count(F.lit(1)).alias("n")).withColumn("what", F.lit(name)) for name, df in (("both", a.intersect(b)), ("orders", a.subtract(b)), ("customers", b.subtract(a)), ("all", a.union(b).distinct()))])


@query("mbr_union_embeddings")
def _(s, d):
    """Boxes of the vectors' first three elements by label, by a grouped aggregate for any number of dimensions."""
    corner = F.array(*[F.floor((F.col("embedding")[k].cast("double") + 1) * 32768).cast("long") for k in range(3)])
    e = views.table(s, d, "embeddings").select(F.col("label").cast("long").alias("label"), corner.alias("at"))
    return e.groupBy("label").agg(F.array_join(rle.mbr_union("at", "at"), ",").alias("box"))


@query("file_bitmap_concat_embeddings")
def _(s, d):
    """Bitmaps of files as binary codes put together by a grouped aggregate."""
    q = raster.tile_quality(views.tiles(s, d, "embeddings"), 120, 136)
    code = rle.rle_pack(rle.rle_decode(F.col("rle")))
    whole = q.select("file", "tile", code.alias("code")).groupBy("file").agg(rle.rle_concat("tile", "code").alias("code"))
    return whole.select("file", F.array_join(rle.rle_unpack("code"), "").alias("bits"))


@query("box_cells_sql")
def _(s, d):
    """The table function of box cells, called from SQL."""
    rle.register(s)
    _boxes(s, d).createOrReplaceTempView("geobulk_boxes")
    return s.sql("SELECT bid, count(*) AS n_cells FROM geobulk_boxes, LATERAL box_cells(bx0, by0, bx1, by1, 1024) GROUP BY bid")


# Streams, run to completion
def _stream(s: SparkSession, d: str) -> DataFrame:
    return streams.assign(streams.read_events(s, d), fitted(coded(s, d, "events"), 8))


QUERIES["stream_assign_counts"] = lambda s, d: streams.finish(_stream(s, d).select("oid", "f")).groupBy("f").agg(F.count(F.lit(1)).alias("n"))
QUERIES["stream_tumbling_mbr"] = lambda s, d: streams.finish(streams.tumbling_mbr(_stream(s, d)), "complete").withColumn("start", F.unix_seconds("start"))
QUERIES["stream_sliding_counts"] = lambda s, d: streams.finish(streams.sliding_counts(_stream(s, d)), "complete").withColumn("start", F.unix_seconds("start"))
QUERIES["stream_session_tiles"] = lambda s, d: streams.finish(streams.session_tiles(_stream(s, d)), "complete").withColumn("start", F.unix_seconds("start"))
QUERIES["stream_drift"] = lambda s, d: streams.finish(streams.drift(_stream(s, d)), "complete").withColumn("start", F.unix_seconds("start"))
#: Every third object is sent twice.
QUERIES["stream_dedup"] = lambda s, d: streams.finish(streams.deduplicated(_stream(s, d).unionByName(_stream(s, d).where("oid % 3 = 0"))).select("oid", "f"))
QUERIES["stream_geofence"] = lambda s, d: streams.finish(streams.geofence(_stream(s, d), metrics.part_boxes(assigned(s, d, "events", 4)))).groupBy("fence").agg(F.count(F.lit(1)).alias("n"))
QUERIES["stream_interval_join"] = lambda s, d: streams.finish(streams.interval_join(streams.read_events(s, d), streams.read_events(s, d)))
QUERIES["stream_closed_runs"] = lambda s, d: streams.finish(streams.run_state(streams.read_events(s, d)))
