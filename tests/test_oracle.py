"""Queries with SQL text against the oracle engine on the smallest tables."""

import duckdb
import pytest

from graphloom.plans import workloads

SF = "/root/testdata/sf0.001"
FEW = ["graph_stats_copart2", "graph_stats_turns", "agg_sum", "agg_symnorm", "forward2_sum_int", "cost_factors_chunk_copart2", "cost_summary_random", "affinity_after_moves", "swap_round_1", "heavy_edge_match", "priority_list", "bin_costs", "queue_finish", "sample_blocks_25_10", "throughput_sum", "rollup_report"]


@pytest.fixture(scope="module")
def oracle():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", FEW)
def test_query(name, spark, oracle):
    mine = workloads.QUERIES[name](spark, SF)
    cols = sorted(mine.columns)
    got = sorted(map(str, (tuple(r) for r in mine.select(cols).collect())))
    want = oracle.execute(f"select {', '.join(cols)} from ({workloads.SQL[name]})").fetchall()
    assert got == sorted(map(str, want))
