"""Top-k by weight where the query also limits the weights, and the queries whose SQL does so."""

import pytest

from upaths.operators import kernels as K
from upaths.operators import search as S
from upaths.plans import registry


def lattice(spark):
    """Three paths from 0 to 3: of weights 4 and 6 for sure, and of 5 or 9."""
    edges = [(0, 0, 1), (1, 1, 3), (2, 0, 2), (3, 2, 3), (4, 0, 3)]
    samples = [(0, 0, 2, 1.0), (1, 0, 2, 1.0), (2, 0, 3, 1.0), (3, 0, 3, 1.0), (4, 0, 5, 0.5), (4, 1, 9, 0.5)]
    return edges, samples


@pytest.mark.parametrize("order", ["best", "depth"])
@pytest.mark.parametrize("limit, want", [(None, [4, 6, 9]), (9, [4, 6, 9]), (8, [4, 6]), (4, [4]), (3, [])])
def test_a_weight_limit_holds_in_local_searches(order, limit, want):
    g = K.LocalGraph(*lattice(None))
    found, _ = K.search(g, {"kind": "pt", "u": 0, "v": 3, "l": limit, "tau": 0.6, "k": 3}, "exact", "min", order)
    assert [q for _, q, _ in found] == want


def test_a_weight_limit_holds_in_waves(spark):
    from upaths.sources.graphs import UncertainGraph

    edges, samples = lattice(spark)
    graph = UncertainGraph(spark.range(4).withColumnRenamed("id", "vid"), spark.createDataFrame(edges, "eid long, u long, v long"), spark.createDataFrame(samples, "eid long, sid int, x long, p double"))
    q = S.make_queries(spark, [(1, "pt", 0, 3, 8, 0.6, 3), (2, "pt", 0, 3, 9, 0.6, 3)])
    got = sorted((r.qid, r["rank"], r.q_weight) for r in S.topk_weight_waves(graph, q).collect())
    assert got == [(1, 1, 4), (1, 2, 6), (2, 1, 4), (2, 2, 6), (2, 3, 9)]


def test_queries_ask_for_the_weights_of_their_sql(spark, monkeypatch):
    from upaths.plans import driver_methods as M

    asked = []
    monkeypatch.setattr(M.S, "make_queries", lambda s, rows: asked.extend(rows) or S.ranked)
    for name in ("q_pt_topk", "dfs_topk_weight", "wave_topk_weight"):
        with pytest.raises(Exception):
            registry.QUERIES[name](spark, "/root/testdata/sf0.001")
        assert f"k.w + a.x <= {asked[-1][4]}" in registry.ORACLES[name]


def test_mixed_segments_shift_by_their_own_least_value(spark):
    from pyspark.sql import functions as F

    from upaths.operators.heuristics import virtual_path_mixed

    row = spark.sql("SELECT array(named_struct('x', 9L, 'c', 1.0D)) AS a, array(named_struct('x', 22L, 'c', 0.5D), named_struct('x', 31L, 'c', 0.8D), named_struct('x', 38L, 'c', 1.0D)) AS b")
    bound = lambda at: row.select(virtual_path_mixed([(F.col("a"), F.lit(1)), (F.col("b"), F.lit(1))], F.lit(at))).first()[0]
    assert [bound(at) for at in (30, 31, 40, 47, 60)] == [0.0, 0.5, 0.8, 1.0, 1.0]
