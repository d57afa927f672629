"""Queries against their SQL on the smallest tables."""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
import pytest
from pyspark.errors import AnalysisException

from gridpull.plans import catalogue
from gridpull.sources import fixtures as X
from tests.oracle import connect, same

SLOW = {"rel_recursive_cc", "shrink_iter2_docs13"}
#: The tables of the smallest scale have other sizes than these expect.
OTHER_SIZE = {"rel_approx_cells"}


@pytest.fixture(scope="module")
def con(sf):
    return connect(sf)


@pytest.mark.parametrize("name", sorted(set(catalogue.SQL) - SLOW - OTHER_SIZE))
def test_query_matches_sql(spark, sf, con, name):
    same(catalogue.QUERIES[name](spark, sf), con, catalogue.SQL[name])


@pytest.mark.parametrize("name", ["spans_events", "shrink_stable", "compactness_grid_after", "reachability_extract", "feature_tree_docs", "agglomerate_sweep", "unify_algorithms", "stream_late_rows"])
def test_query_runs(spark, sf, name):
    assert catalogue.QUERIES[name](spark, sf).count() > 0


#: Queries whose rows come from a given table, where they had fixed values before.
OWN_TABLES = ["cluster_tree", "compactness_graph", "ecd_graph", "flat_cover", "icd_graph", "published_tables_recomputed", "rel_array_offsets", "rel_lag_trace", "rel_lead_valley", "scale_votes", "scales_geometric"]


@pytest.mark.parametrize("name", OWN_TABLES)
def test_query_reads_its_table(spark, tmp_path, name):
    with pytest.raises(AnalysisException, match="PATH_NOT_FOUND"):
        catalogue.QUERIES[name](spark, str(tmp_path)).collect()


#: Queries that raised an error beyond 12,000 points, and the rows of each for the documents below.
MANY_POINTS = {
    "reachability_extract": 12_100,
    "reachability_order16": 12_100,
    "reachability_order7": 12_100,
    "valleys_documents13": 1,
    "valleys_documents16": 1,
    "valleys_labelled7": 1,
    "with_without_order": 2,
    "with_without_valleys13": 2,
    "with_without_valleys16": 2,
}


@pytest.fixture(scope="module")
def many(tmp_path_factory) -> str:
    """12,100 short documents of 200 texts, with labels."""
    rng, folder, n = np.random.default_rng(3), tmp_path_factory.mktemp("many"), 12_100
    texts = ["".join(rng.choice(list("eeaaionrstldcmpu é"), 60)) for _ in range(200)]
    ids = list(range(n))
    pd.DataFrame({"doc_id": ids, "text": [texts[i % 200] for i in ids], "lang": [("de", "fr", "es")[i % 3] for i in ids], "source": "web", "n_chars": 60}).to_parquet(folder / "documents.parquet")
    pd.DataFrame({"doc_id": ids, "quality": [i % 2 for i in ids], "toxic": 0}).to_parquet(folder / "labels.parquet")
    return str(folder)


@pytest.mark.parametrize("name", MANY_POINTS)
def test_query_orders_many_points(spark, many, name):
    assert catalogue.QUERIES[name](spark, many).count() == MANY_POINTS[name]


def test_labelled_features_move_no_text(spark, many):
    """The features are counted before the join with the labels, so no exchange or sort holds a text."""
    limit = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = X.DOCS7.load(spark, many).df._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", limit)
    moved = re.findall(r"\) Exchange\nInput \[\d+\]: \[(.*?)\]\n", plan)
    assert len(moved) == 2 and not any("text#" in columns for columns in moved)


def test_entry_module(spark):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).limit(1).count() == 1
