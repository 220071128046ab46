"""Worked examples and a few driver queries against DuckDB."""

import duckdb
import pytest

from upaths.plans import registry

DATA = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
EXAMPLES = [f"fig1_example{i}" for i in range(1, 11)]


def rows(df):
    cols = sorted(df.columns)
    flat = lambda v: "null" if v is None or v != v else round(float(v), 6) + 0.0 if isinstance(v, float) else v
    return sorted((tuple(flat(v) for v in r) for r in df[cols].itertuples(index=False, name=None)), key=repr)


@pytest.mark.parametrize("name", [*EXAMPLES, "superpath_reach", "region_array", "roads_samples_normal", "op_asof_join", "op_udtf", "op_path_filter"])
def test_query_equals_its_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    assert rows(registry.QUERIES[name](spark, DATA).toPandas()) == rows(con.execute(registry.ORACLES[name]).df())


def test_flagship(spark):
    got = {(r.qid, r.path) for r in registry.flagship(spark, DATA).collect()}
    assert got and all(q in (1, 2) for q, _ in got)


def test_edge_text_and_graph_files(spark, tmp_path):
    from upaths.sources.files import EdgeTextSource, load_graph, read_edges, save_graph
    from upaths.sources.graphs import worked_example

    (tmp_path / "roads.txt").write_text("0 1 2 10.5\n1 2 3 4.0\n2 3 2 4.0\n")
    spark.dataSource.register(EdgeTextSource)
    df = spark.read.format("edge_text").options(path=str(tmp_path / "roads.txt"), splitBytes="13").load()
    assert sorted(map(tuple, df.collect())) == [(1, 2, 10.5), (2, 3, 4.0), (3, 2, 4.0)]
    (tmp_path / "e.csv").write_text("1,2,10\n2,1,9\n3,3,1\n")
    assert [tuple(r)[1:] for r in read_edges(spark, "csv", str(tmp_path / "e.csv")).collect()] == [(1, 2, 9)]
    save_graph(worked_example(spark), str(tmp_path / "g"), 1)
    assert load_graph(spark, str(tmp_path / "g"), 1, joints=True).samples.count() == 18


def test_threshold_is_whole_or_refused_whatever_the_plan(spark, monkeypatch):
    from upaths.operators import search as S
    from upaths.plans import queries as Q
    from upaths.plans.driver_methods import mesh_query
    from upaths.sources import graphs as G

    graph, asked, hops = G.nation_mesh(spark, "/root/testdata/sf0.001"), mesh_query(spark), []
    local, sweep = Q.threshold(graph, asked), S.sweep
    want = {(r.qid, r.path, r.hops, r["rank"], r.complete, round(r.reach, 9)) for r in local.collect()}
    monkeypatch.setattr(S, "LOCAL_BYTES", 0)
    monkeypatch.setattr(S, "sweep", lambda g, q, max_hops=None, *a: hops.append(max_hops) or sweep(g, q, max_hops, *a))
    far = Q.threshold(graph, asked)
    assert far.columns == local.columns and hops == [None]
    assert {(r.qid, r.path, r.hops, r["rank"], r.complete, round(r.reach, 9)) for r in far.collect()} == want
    with pytest.raises(ValueError):
        Q.threshold(graph, asked, "bucket")
