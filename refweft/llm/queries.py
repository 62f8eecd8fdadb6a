"""The queries of the training-data operators and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of the 4-word-shingle Jaccard graph at 85 %, of all documents."""
    from refweft.llm.ngram_join import jaccard_components

    return jaccard_components(table(spark, sf_dir, "documents"), k=4, num=85, den=100)


def op7_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of all pages."""
    from refweft.llm.html_text import extract_pages

    return extract_pages(table(spark, sf_dir, "pages"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base counts and divergence verdict of all documents."""
    from refweft.llm.quality import assess

    return assess(table(spark, sf_dir, "documents"))


def op4_length_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Optimal length buckets and token-budget batches of all documents, by word count."""
    from refweft.llm.mixing import n_words
    from refweft.llm.packing import pack

    return pack(table(spark, sf_dir, "documents"), n_words(F.col("text")))


def op9_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mix of all documents at source weights 5, 2, 1."""
    from refweft.llm.mixing import mix

    return mix(table(spark, sf_dir, "documents"))


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents without the words of 35-word windows that occur again."""
    from refweft.llm.substrings import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents"), window=35).drop("kept_text")


def op2_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents as token-id files, read back."""
    from refweft import _tokenizer_assets

    from refweft.llm.token_files import read_token_files, write_token_files

    return read_token_files(*write_token_files(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json")))


def op3_media_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents as image tiles, read back with their difference hashes."""
    from refweft.llm.media import tile_features, write_tiles

    return tile_features(spark.read.parquet(write_tiles(table(spark, sf_dir, "documents"))))


def op5_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence notices and texts in all documents."""
    from refweft.llm.licences import scan

    return scan(table(spark, sf_dir, "documents"))


def op6_warc_reassembly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pages as WARC archives of segmented records, reassembled."""
    from refweft.llm.warc import read_archives, write_archives

    return read_archives(write_archives(table(spark, sf_dir, "pages")), keep_payload=False).drop("url")


QUERIES = {
    f.__name__: f
    for f in (
        op1_ngram_jaccard, op2_token_files, op3_media_tiles, op4_length_buckets, op5_licence_scan, op6_warc_reassembly,
        op7_html_extraction, op8_quality_rules, op9_mix_sources, op10_substring_dedup,
    )
}
_WORDS = r"regexp_extract_all({}, '[^\x20\x09-\x0D]+')"
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

#: Queries that SQL can state.  The others draw by hash (9), use a tokenizer (2), media or
#: archive formats with hashes DuckDB lacks (3), a dynamic programme (4), multisets of bigrams (5),
#: DOM trees (7) or corpus-wide distances (8); tests/llm holds them against brute force.
SQL: dict[str, str] = {
    "op1_ngram_jaccard": f"""with recursive w as (select doc_id, {_WORDS.format(_LOWER)} w from documents),
s as (select doc_id, case when len(w) >= 4 then list_distinct(list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i+3], ' '))) when len(w) > 0 then [array_to_string(w, ' ')] else [] end g from w),
e as (select doc_id, unnest(g) g, len(g) n from s),
p as (select a.doc_id x, b.doc_id y, count(*) o, any_value(a.n) na, any_value(b.n) nb from e a join e b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2),
l as (select x, y from p where 100 * o >= 85 * (na + nb - o)), sym as (select x, y from l union select y, x from l),
reach as (select x, y from sym union select r.x, s.y from reach r join sym s on s.x = r.y),
c as (select x doc_id, least(x, min(y)) c from reach group by x)
select doc_id, len(g)::bigint n_shingles, coalesce(c, doc_id) component_id, case when len(g) > 0 then count(*) over (partition by list_sort(g)) else 1 end n_copies from s left join c using (doc_id)""",
    "op6_warc_reassembly": """with p as (select page_id, strlen(coalesce(html, ''))::bigint b, sha1(coalesce(html, '')) d from pages),
f as (select d, max(page_id) m from p where b >= 1000 group by d)
select page_id, b payload_bytes, d payload_digest, case when page_id <> m then 'revisit' else 'response' end record_type, case when page_id <> m then m end refers_to from p left join f using (d)""",
    "op10_substring_dedup": f"""with w as (select doc_id, {_WORDS.format("coalesce(text, '')")} w from documents),
v as (select doc_id, i, md5(array_to_string(w[i:i+34], ' ')) h from (select doc_id, w, unnest(range(1, len(w) - 33)) i from w)),
r as (select doc_id, i from (select doc_id, i, count(*) over (partition by h) n from v) where n > 1),
gone as (select distinct doc_id, unnest(range(i, i + 35)) pos from r),
kept as (select doc_id, string_agg(x, ' ' order by pos) t, count(*) n from (select doc_id, unnest(w) x, unnest(range(1, len(w) + 1)) pos from w) anti join gone using (doc_id, pos) group by doc_id)
select doc_id, len(w)::bigint n_words, (len(w) - coalesce(n, 0))::bigint n_removed, sha256(coalesce(t, '')) kept_sha256 from w left join kept using (doc_id)""",
}
