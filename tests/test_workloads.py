"""Registered queries against DuckDB on the smallest tables, and the shape of the results."""

import duckdb
import pytest

import refweft.workloads as W

CHECKED = (
    "refs_person", "refs_article", "refs_venue", "refs_mail", "value_pairs_name", "value_pairs_venue", "atomic_graph_nodes", "assoc_edges_weak", "score_rv_person",
    "score_total_round1", "propagate_round2", "enrichment_pooled_nodes", "independent_clusters_person", "accuracy_by_slice", "cannot_link_names", "negative_pass_if_merged",
    "gap_reduction", "isolated_pruned", "assoc_edges_strong", "propagation_strata", "propagation_basic", "accuracy_propagation", "accuracy_traditional", "derived_non_merge", "mail_sessions", "asof_last_order", "page_range_pairs", "product_shared_suppliers", "doc_quotes_benchmark", "stream_hourly",
)


@pytest.fixture(scope="module")
def tables(sf_dir):
    from refweft.sources.tables import SCHEMAS

    con = duckdb.connect()
    for t in SCHEMAS:
        con.execute(f"create view {t} as select * from read_parquet('{sf_dir}/{t}.parquet')")
    return con


def plain(v):
    return round(float(v), 6) if isinstance(v, float) or hasattr(v, "quantize") else v


@pytest.mark.parametrize("name", CHECKED)
def test_equals_sql(spark, sf_dir, tables, name):
    df = W.QUERIES[name](spark, sf_dir)
    cur = tables.execute(W.SQL[name])
    names = [c[0] for c in cur.description]
    assert sorted(df.columns) == sorted(names)
    want = sorted(repr([plain(r[names.index(c)]) for c in df.columns]) for r in cur.fetchall())
    assert sorted(repr([plain(v) for v in r]) for r in df.collect()) == want


def test_full_method_beats_baseline(spark, sf_dir):
    rows = {(r.cls, r.method): r for r in W.QUERIES["accuracy_full"](spark, sf_dir).collect()}
    person, base = rows["Person", "full"], rows["Person", "independent"]
    assert person.recall > base.recall and person.partitions < base.partitions
    assert rows["Venue", "full"].recall > rows["Venue", "independent"].recall
    assert rows["Article", "full"].recall >= rows["Article", "independent"].recall > 0.9


def test_stream_equals_batch(spark, sf_dir):
    r = W.QUERIES["stream_vs_batch_clusters"](spark, sf_dir).first()
    assert r.different == 0 and r.batch_clusters == r.stream_clusters


def test_queries_and_sql_agree_on_names():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
