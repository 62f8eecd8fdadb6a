"""A corpus pipeline of the training-data operators, stage by stage.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor
kept; all but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from refweft.llm.mixing import n_words, repeated_by_mix
from refweft.llm.ngram_join import one_per_component
from refweft.llm.packing import pack
from refweft.llm.quality import keep_passing
from refweft.llm.store import materialise
from refweft.llm.substrings import without_repeats


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go.

    Null and empty texts have no words and are rejected; null languages are held
    against the profile of all texts; rows that repeat an id, or whole rows, are
    judged each; an empty table stays empty; other columns pass through.
    """
    return keep_passing(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near duplicates (five words, 0.8) the document with the least id stays.

    Rows of one id with different texts are documents of their own; rows equal in
    id and text are one document and all stay, as do null and empty texts and
    components without any id; an empty table stays empty.
    """
    return one_per_component(docs, k=5, num=80, den=100)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 50 words or more that occur again are cut out, all copies alike; documents left without words go.

    Texts are found by their words, so null and repeated ids are ordinary rows;
    null and empty texts stay; an empty table stays empty.
    """
    return without_repeats(docs, window=50)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as many times as the mix takes it.

    A null source is a source, a null text has size 0 and is taken or not like
    others; rows equal in id, text and source get equal numbers; an empty table
    stays empty.
    """
    return repeated_by_mix(docs)


def length_buckets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Length bucket and batch of each document.

    Null text has length 0 and goes to the smallest bucket; null and repeated ids
    are ordinary rows; an empty table gives no rows.
    """
    return pack(docs, n_words(F.col("text")))


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("substring_dedup", substring_dedup),
    ("mix_sources", mix_sources),
    ("length_buckets", length_buckets),
]

#: The near-duplicate and divergence stages have no SQL form; brute-force versions in tests/llm stand in.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to ``documents``, each on what the one before kept."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
