"""Every query with SQL gives its rows, on the smallest tables."""

import os

import pytest
from pyspark.sql import Row

from walkpush import catalog, operators, streaming

#: One method query of each kind against its SQL; the whole catalogue where WALKPUSH_ALL is set.
METHODS = (
    "edges_basket", "edges_weblinks", "edges_knn", "sweep_until", "sweep_load_placed", "walk_endpoints", "walk_index_flushed", "settle_guarantee", "settle_all",
    "ppr_two_cycle", "ppr_batch", "ppr_top_k", "top_k_probe", "power_batch", "threshold_push", "push_then_walk", "pipelined_mc_rounds", "accuracy_topk",
    "lpt_load", "partition_balance", "ledger_rounds", "space_rows", "udf_multinomial_split", "udf_map_in_arrow_walks", "graph_conductance", "ablation_exit_rules",
)
NAMES = list(catalog.queries()) if os.environ.get("WALKPUSH_ALL") else [*operators.QUERIES, *streaming.QUERIES, *METHODS]


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, small, duck, name):
    df = catalog.queries()[name](spark, small)
    columns = sorted(df.columns)
    got = sorted(str(r) for r in df.select(*columns).collect())
    sql = catalog.oracles().get(name)
    if sql is None:
        assert got
        return
    r = duck.sql(sql)
    assert sorted(r.columns) == columns
    at = [r.columns.index(c) for c in columns]
    assert got == sorted(str(Row(**{c: row[i] for c, i in zip(columns, at, strict=True)})) for row in r.fetchall())


def test_entry(spark, small):
    rows = catalog.entry(spark, small).collect()
    assert [r["rank"] for r in rows] == list(range(1, 11))
