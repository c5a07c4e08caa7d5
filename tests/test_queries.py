"""Every query with a SQL twin against DuckDB on the smallest tables, a sample of them to keep the run short; all are named apart."""

import duckdb
import pytest

import __spark_entry__ as entry
from latticegraph.plans import registry
from tests.conftest import TINY

NAMES = ["pagerank_g1", "pagerank_normalized_dangling_g5", "dice_g1", "partition_tag_g1", "slice_quantile_g2", "gather_cross_g1", "edges_of_g1", "components_star_g7", "matmul_gram_g1", "multilabel_g7", "edge_stream_pagerank_g1", "join_asof", "agg_cube", "stream_tumbling", "source_triples"]


def plain(rows):
    return sorted(tuple("None" if v is None else f"{v:.6g}" if isinstance(v, float) else str(v) for v in r) for r in rows)


@pytest.fixture(scope="session")
def duck():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{TINY}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_matches_sql(spark, duck, name):
    df = registry.queries()[name](spark, TINY)
    got = duck.execute(registry.oracle_sql()[name])
    names = [c[0] for c in got.description]
    assert sorted(names) == sorted(df.columns)
    assert plain(df.select(*names).collect()) == plain(got.fetchall())


def test_entry(spark):
    rows = entry.entry(spark).collect()
    assert len(rows) == 20 and rows[0]["rank"] == max(r["rank"] for r in rows)


def test_registry():
    assert set(registry.oracle_sql()) <= set(registry.queries())


@pytest.mark.parametrize("name", ["access_plans", "fit_runtime_demo", "minimise_cuts_demo", "udtf_slices"])
def test_demos_read_their_tables(spark, duck, name, tmp_path):
    test_matches_sql(spark, duck, name)
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        registry.queries()[name](spark, str(tmp_path)).collect()


def test_prediction_report_reads_the_lines(spark, duck):
    rows = registry.queries()["prediction_report_demo"](spark, TINY).collect()
    settings = duck.execute("select count(distinct (l_orderkey % 16, l_partkey % 9, l_suppkey % 9)) from lineitem").fetchall()
    assert [(len(rows),)] == settings and all(abs(r.real_s - r.predicted_s) < 1e-3 for r in rows)


@pytest.fixture(scope="session")
def few_documents(spark, tmp_path_factory):
    """Documents that share lines in a chain, one line of all but two, a lone document, labels of some."""
    path = tmp_path_factory.mktemp("few")
    line = lambda x: f"a line of more than twenty characters {x}"
    texts = [[line("all"), line(k), line(k // 2)] for k in range(12)] + [[line("alone")], [line(3), line(4), "short"]]
    rows = [(k, "\n".join(t), "en" if k % 3 else "de", "web") for k, t in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(k, k % 2, int(k > 6)) for k in range(0, 14, 3)], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    con = duckdb.connect()
    for t in ("documents", "labels"):
        con.execute(f"create view {t} as select * from '{path}/{t}.parquet/*.parquet'")
    return str(path), con


@pytest.mark.parametrize("name", ["attr_transition_g7", "attr_walk_g7", "components_g7", "multilabel_f1_g7", "multilabel_g7", "components_star_g7", "graph_g7", "graph_stats_g7"])
def test_shared_lines_make_no_pairs(spark, few_documents, monkeypatch, name):
    from latticegraph import graphs

    monkeypatch.setitem(graphs.BUILDERS, "g7", lambda *_: pytest.fail("pairs of documents"))
    path, con = few_documents
    df = registry.queries()[name](spark, path)
    got = con.execute(registry.oracle_sql()[name])
    names = [c[0] for c in got.description]
    assert plain(df.select(*names).collect()) == plain(got.fetchall())


@pytest.mark.parametrize("name", ["attr_cluster_g7", "cluster_quality_lang", "workload_attr_cluster"])
def test_attribute_clusters_make_no_pairs(spark, few_documents, monkeypatch, name):
    from latticegraph import graphs

    monkeypatch.setitem(graphs.BUILDERS, "g7", lambda *_: pytest.fail("pairs of documents"))
    path, _ = few_documents
    assert registry.queries()[name](spark, path).count() == {"attr_cluster_g7": 14, "cluster_quality_lang": 1, "workload_attr_cluster": 2}[name]
