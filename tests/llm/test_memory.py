"""Memory of the Python side, whatever the size of a batch."""

import random
import tracemalloc

import pyarrow as pa

from refweft.llm import quality as Q


def test_rules_hold_little_beside_their_batch():
    rnd = random.Random(7)
    texts = pa.array([" ".join(rnd.choices(["amber", "basin", "cedar", "delta"], k=300)) for _ in range(4_000)])
    langs = pa.array(["en"] * len(texts))
    assert texts.nbytes > 7_000_000
    tracemalloc.start()
    try:
        profile = list(Q._collect_profile(iter([pa.RecordBatch.from_arrays([texts, langs], names=["text", "lang"])])))
        judged = sum(s.n for s, _ in Q.judge(texts, langs, {}, Q.RULES))
        assert profile and judged == len(texts)
        assert tracemalloc.get_traced_memory()[1] < 40_000_000
    finally:
        tracemalloc.stop()
