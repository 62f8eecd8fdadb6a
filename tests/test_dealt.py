"""References dealt by data set: the same pairs and edges, and none of them shuffled."""

import re
from collections import Counter

import pytest

import refweft.workloads as W
from refweft.operators import constraints as K
from refweft.operators import graph as G
from refweft.operators import metrics as M
from refweft.operators import relational as R
from refweft.operators.closure import components_of_sets
from refweft.plans.independent import scored_pairs


@pytest.fixture(scope="module")
def stored(spark, sf_dir):
    refs = W.personal(spark, sf_dir)
    return refs, G.atomic_nodes(refs, W.PLAIN)


def rows(df):
    return Counter(map(tuple, df.collect()))


@pytest.mark.parametrize("cls", W.PLAIN.classes)
def test_pairs_are_those_of_shuffled_tables(spark, sf_dir, stored, cls):
    got = W.plain_nodes(spark, sf_dir, cls)
    assert rows(got) == rows(stored[1].where(f"cls = '{cls}'").select(*got.columns))


@pytest.mark.parametrize("name", ("candidates_person", "candidates_article", "candidates_venue", "cannot_link_names", "cannot_link_accounts"))
def test_pairs_are_not_shuffled(spark, sf_dir, name):
    plan = W.QUERIES[name](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    dealt = {re.sub(r"#\d+L?", "", x) for x in re.findall(r"Exchange hashpartitioning\((.*), \d+\), ", plan)}
    assert dealt == {"ds"}


@pytest.mark.parametrize("name", ("assoc_edges_strong", "assoc_edges_weak", "assoc_edges_real"))
def test_edges_are_not_shuffled(spark, sf_dir, monkeypatch, name):
    monkeypatch.setattr(W, "_KEPT", {})
    plan = W.QUERIES[name](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    dealt = {re.sub(r"#\d+L?", "", x) for x in re.findall(r"Exchange hashpartitioning\((.*), \d+\), ", plan)}
    assert dealt == {"ds"}


def test_accounts_clash_among_messages_only(spark, sf_dir, stored):
    refs, nodes = stored
    assert rows(W.QUERIES["cannot_link_accounts"](spark, sf_dir)) == rows(K.account_pairs(refs, nodes).select("lo", "hi"))


@pytest.mark.parametrize("name, by", (("accuracy_indep", ("cls",)), ("accuracy_by_slice", ("cls", "slice")), ("accuracy_by_source", ("cls", "source"))))
def test_baseline_is_measured_where_it_lies(spark, sf_dir, monkeypatch, name, by):
    """The same measures as those of the baseline on shuffled tables, which are not made for them."""
    want = rows(M.accuracy(W.baseline(spark, sf_dir), W.sliced(W.personal(spark, sf_dir).gold), by))
    monkeypatch.setattr(W, "_KEPT", {})

    def personal(*_):
        raise AssertionError("the shuffled tables are made")

    monkeypatch.setattr(W, "personal", personal)
    assert rows(W.QUERIES[name](spark, sf_dir)) == want


def test_components_of_sets(spark):
    """Chains, rings, loops, repeated pairs and the same ids in two data sets."""
    pairs = [("x", i, i + 1) for i in range(1, 60)] + [("x", 100, 101), ("x", 101, 102), ("x", 102, 100), ("y", 7, 7), ("y", 9, 1), ("y", 9, 1), ("y", 1, 100)]
    got = components_of_sets(spark.createDataFrame(pairs, "ds string, lo long, hi long")).collect()
    assert {(r.ds, r.node): r.label for r in got} == {("x", i): 1 for i in range(1, 61)} | {("x", i): 100 for i in (100, 101, 102)} | {("y", 7): 7, ("y", 1): 1, ("y", 9): 1, ("y", 100): 1}


def test_best_partners_are_not_shuffled(spark, sf_dir, stored):
    got = W.QUERIES["best_neighbour_topk"](spark, sf_dir)
    plan = got._jdf.queryExecution().executedPlan().toString()
    dealt = {re.sub(r"#\d+L?", "", x) for x in re.findall(r"Exchange hashpartitioning\((.*), \d+\), ", plan)}
    assert dealt == {"ds"}
    assert rows(got) == rows(R.best_neighbours(scored_pairs(stored[0], W.PLAIN)))
