"""Pairs of texts of which one contains the other are linked up to the threshold."""

import pytest


@pytest.mark.parametrize("at_front", [False, True])
def test_isolated_pair_of_which_one_contains_the_other(spark, at_front):
    from refweft.llm.ngram_join import jaccard_components

    rows, want = [], {}
    for pair, (base, more) in enumerate([(100, 8), (100, 12), (100, 17), (100, 18), (400, 70), (40, 7), (40, 8)]):
        words = [f"w{pair}x{i}" for i in range(base + 4)]
        extra = [f"n{pair}x{i}" for i in range(more)]
        a, b = 2 * pair, 2 * pair + 1
        rows += [(a, " ".join(words)), (b, " ".join(extra + words if at_front else words + extra))]
        want |= {a: a, b: a if 100 * base >= 85 * (base + more) else b}
    docs = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)  # one Arrow batch, so shared shingles weigh more
    assert {r.doc_id: r.component_id for r in jaccard_components(docs, 5, 85, 100).collect()} == want
