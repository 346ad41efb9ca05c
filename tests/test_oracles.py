"""Every catalogue query that has a DuckDB answer gives it, on the smallest tables."""

import pytest

from geobulk.plans import catalog, oracles
from tests.oracle import duck, same


@pytest.fixture(scope="module")
def answers(sf_dir):
    return duck(sf_dir)


def test_every_oracle_has_a_query():
    assert set(oracles.ORACLES) <= set(catalog.QUERIES)


#: The others are compared by the driver; these cover each module once.
NAMES = (
    "z_order_lineitem", "hilbert_lineitem", "gray_events", "splitters_distributed_r16", "assign_ties_customer", "balance_empty_embeddings_r64",
    "packed_nodes_lineitem_r8", "str_nodes_orders", "consolidated_extra_level", "overlap_grid_join_r64", "range_query_insertion_orders", "knn_batch_supplier",
    "range_join_boxes", "tile_quality_documents", "file_bitmap_lineitem", "split_plan_documents", "rle_roundtrip_embeddings", "stream_session_tiles",
)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_duckdb(spark, sf_dir, answers, name):
    same(catalog.QUERIES[name](spark, sf_dir), answers.sql(oracles.ORACLES[name]))


def test_entry(spark):
    import __spark_entry__ as entry

    row = entry.entry(spark).first()
    assert row["n_objects"] == 6000 and row["total_levels"] == row["subtree_levels"] + 1
