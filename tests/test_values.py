"""Value pairs on arrays: those of Spark's expressions, also of odd strings."""

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import refweft.workloads as W
from refweft.operators import graph as G
from refweft.operators import local as L
from refweft.operators.values import Spelt
from refweft.sources.worlds import ReferenceSet

LONG = "amber basin cedar delta ember fjord grove haven inlet jetty knoll ledge marsh north oasis"
PERSONS = [
    ("Adela Barander", "bar_ad@x.org"), ("A. Barander", "BAR_ad@y.org"), ("Barander, Adela", None), ("Barander,A.", "adela"), ("Baranderr, Adel", "baranderadela@x.org"), ("adela", "_"), ("", ""), (None, "baranderr_adela2@x"),
    ("Adela  Barander", "@"), (", ", "ad_barander@z@q"), ("Ädelä Bäränder", "ädelä_bäränder@x"), ("Ad Bar,", None), ("a b c", "a_b_c@d"), ("Adele " + "Barander" * 10, "barand" * 12 + "@x"), ("Adela " + "Barander" * 9 + "Barende", "barand" * 11 + "brnd@x"),
]
ARTICLES = [("Amber basin cedar", "1-5"), ("amber basin cedar delta", "1-6"), ("amber basin", "1"), ("Amber Basin", None), ("amber", "-"), ("", ""), (LONG, "12-5"), (LONG.replace("knoll", "knall"), "12"), (LONG + " prairie", "12-5"), ("amber amber basin", "01-5"), (None, "1-5")]
VENUES = ["Intl Conf Amber", "Intl Conf Amber Series", "ICA1", "ica 12", "IC", "7", "", " ", "intl conf ambre", "International Conference on Amber", "ICoA"]


def pairs(spark, e, refs):
    return Counter(tuple(r) for r in G.value_pairs(refs, e, W.PLAIN.insert_threshold).select("ds", "a", "b", "sim").collect())


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(ds, i, n, m) for ds in ("A1", "B2") for i, (n, m) in enumerate(PERSONS)]
    persons = spark.createDataFrame([(d, i, n, m, i, None, i % 2, i // 2) for d, i, n, m in rows], "ds string, ref_id long, name string, email string, ent long, article long, pos long, event_id long")
    articles = spark.createDataFrame([("A1", i, t, p, 1990 + i, i) for i, (t, p) in enumerate(ARTICLES)], "ds string, ref_id long, title string, pages string, year int, ent long")
    venues = spark.createDataFrame([("B2", i, n, 1990, None, i) for i, n in enumerate(VENUES)], "ds string, ref_id long, name string, year int, location string, ent long")
    return ReferenceSet(persons, articles, venues, *[None] * 4)


def in_place(refs):
    sets = None
    for name in L.LISTS:
        table = getattr(refs, name)
        one = table.groupBy("ds").agg(F.collect_list(F.struct(*[c for c in table.columns if c != "ds"])).alias(name))
        sets = one if sets is None else sets.join(one, "ds", "full")
    return sets


def test_value_pairs_of_odd_strings(spark, odd):
    import pyarrow as pa

    whole = in_place(odd).toArrow().combine_chunks().to_batches()[0]
    assert isinstance(whole, pa.RecordBatch)
    s = L.read(whole, W.PLAIN)
    for e in G.evidence_types(W.PLAIN):
        cls = L.NAMES.index(e.cls)
        p, texts = s.pairs[cls], s.texts[cls]
        got = Counter((s.ds[d], texts[a], texts[b], x) for d, slot, a, b, x in zip(*(p[c].tolist() for c in ("d", "slot", "a", "b", "sim"))) if slot == e.slot)
        assert got == pairs(spark, e, odd), e.name


def test_edit_distances():
    texts = ["", "a", "ab", "ba", "kitten", "sitting", "x" * 64, "x" * 65, "y" + "x" * 70, "xy" * 40, "é一z", "e一zz"]
    s = Spelt(texts)
    a, b = (x.ravel() for x in np.meshgrid(np.arange(len(texts)), np.arange(len(texts))))

    def slow(x, y):
        row = list(range(len(y) + 1))
        for i, u in enumerate(x, 1):
            last, row[0] = row[0], i
            for j, v in enumerate(y, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (u != v))
        return row[-1]

    want = [slow(texts[i], texts[j]) for i, j in zip(a, b)]
    assert s.edits(a, b).tolist() == want
    assert (s.least_edits(a, b) <= want).all()


def test_no_values_are_shuffled(spark, sf_dir, monkeypatch):
    """Values used to be exploded by key and joined by Spark; references alone reach the operators."""
    monkeypatch.setattr(W, "_KEPT", {})
    for name in ("atomic_graph_nodes", "atomic_graph_edges", "cannot_link_names", "best_neighbour_topk"):
        plan = W.QUERIES[name](spark, sf_dir)._jdf.queryExecution().optimizedPlan().toString()
        assert "MapInArrow" in plan and "Join" not in plan and "levenshtein" not in plan
