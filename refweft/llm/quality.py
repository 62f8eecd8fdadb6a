"""Quality rules: divergence of a text's character-class and common-word profile
from the profile of its language, by the Jensen-Shannon distance.

References are computed over *all* texts: per language, the counts of every
character class and of every word; the most frequent words form the common-word
vocabulary.  The references of the ``broadcast_languages`` largest languages are
broadcast, a size set by parameters; texts of any others meet theirs by a join,
under the same rules.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from refweft.llm.store import materialise
from refweft.llm.words import Slice, gram_hashes, mix64, slices

# The character classes of a profile, by first byte of the code point.
CLASSES = ("lower", "upper", "digit", "space", "newline", "stop_mark", "symbol", "other_ascii", "two_byte", "three_byte", "four_byte")
SYMBOLS = b"#*$%&|<>"
STOP_MARKS = b".,;:!?'\"()-"


def _class_table() -> np.ndarray:
    table = np.full(256, -1, dtype=np.int64)  # -1: continuation byte, no code point of its own
    table[:128] = CLASSES.index("other_ascii")
    for name, members in (
        ("lower", range(97, 123)),
        ("upper", range(65, 91)),
        ("digit", range(48, 58)),
        ("space", b" \t\v\f\r"),
        ("newline", b"\n"),
        ("stop_mark", STOP_MARKS),
        ("symbol", SYMBOLS),
        ("two_byte", range(0xC0, 0xE0)),
        ("three_byte", range(0xE0, 0xF0)),
        ("four_byte", range(0xF0, 0xF8)),
    ):
        table[list(members)] = CLASSES.index(name)
    return table


_CLASS = _class_table()
_IS_SYMBOL = np.zeros(256, dtype=bool)
_IS_SYMBOL[list(SYMBOLS)] = True

BASE = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def base_counts(s: Slice) -> dict[str, np.ndarray]:
    """The five counts of the base rules for each text of a slice."""
    n, counts = s.n, s.word_counts
    point = (s.data & 0xC0) != 0x80
    return {
        "n_words": counts,
        "word_chars": s.count_bytes(point & s.inside),
        "n_symbols": s.count_bytes(_IS_SYMBOL[s.data]),
        "n_dup_lines": np.fromiter((_dup_lines(s.data[s.bounds[i] : s.bounds[i + 1]].tobytes()) for i in range(n)), np.int64, n),
        "n_repeat_words": _repeated(s, 3),
    }


def _dup_lines(text: bytes) -> int:
    lines = [x for x in text.split(b"\n") if x and not x.isspace()]
    return len(lines) - len(set(lines))


def _repeated(s: Slice, k: int) -> np.ndarray:
    """Words covered by a window of k words that occurs twice or more in the same text."""
    grams = gram_hashes(s.word_hashes(), k)
    if not len(grams):
        return np.zeros(s.n, dtype=np.int64)
    owner = s.text_of_word()
    whole = owner[: len(grams)] == owner[k - 1 :]
    with np.errstate(over="ignore"):
        keys = grams ^ mix64(owner[: len(grams)].astype(np.uint64) + np.uint64(1))
    at = np.flatnonzero(whole)
    order = np.argsort(keys[at], kind="stable")
    ranked = keys[at][order]
    same = ranked[1:] == ranked[:-1]
    twice = np.zeros(len(ranked), dtype=bool)
    twice[1:] |= same
    twice[:-1] |= same
    step = np.zeros(len(owner) + 1, dtype=np.int64)
    hits = at[order[twice]]
    np.add.at(step, hits, 1)
    np.add.at(step, hits + k, -1)
    covered = np.concatenate(([0], np.cumsum(np.cumsum(step)[:-1] > 0)))
    return np.diff(covered[s.word_bounds])


def class_counts(s: Slice) -> np.ndarray:
    """Code points of each class, one row per text."""
    kinds = _CLASS[s.data]
    owner = np.repeat(np.arange(s.n), np.diff(s.bounds))
    keep = kinds >= 0
    return np.bincount(owner[keep] * len(CLASSES) + kinds[keep], minlength=s.n * len(CLASSES)).reshape(s.n, len(CLASSES))


def js_distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Jensen-Shannon distance (root of the divergence in bits) of count rows p to the row q."""
    p = p / np.maximum(p.sum(axis=1, keepdims=True), 1)
    q = q / max(q.sum(), 1)
    m = (p + q) / 2

    def kl(a, b):
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(a > 0, a * np.log2(a / b), 0.0).sum(axis=1)

    return np.sqrt(np.clip((kl(p, m) + kl(np.broadcast_to(q, p.shape), m)) / 2, 0, 1))


def _collect_profile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per batch: class counts (kind c) and word counts (kind w) of each language."""
    for batch in batches:
        langs = batch.column(1).fill_null("").to_pylist()
        found: dict[str, tuple[np.ndarray, list]] = {}
        for s in slices(batch.column(0)):
            classes, hashes, owner = class_counts(s), s.word_hashes(lower=True), s.text_of_word()
            names = np.array(langs[s.first : s.first + s.n], dtype=object)
            for name in set(names):
                mine = names == name
                total, parts = found.setdefault(name, (np.zeros(len(CLASSES), dtype=np.int64), []))
                total += classes[mine].sum(axis=0)
                words, n = np.unique(hashes[mine[owner]], return_counts=True)
                parts.append((words, n))
        out = {"lang": [], "kind": [], "key": [], "n": []}
        for name, (total, parts) in found.items():
            words = np.concatenate([x for x, _ in parts])
            uniq, back = np.unique(words, return_inverse=True)
            n = np.bincount(back, weights=np.concatenate([x for _, x in parts])).astype(np.int64)
            out["lang"] += [name] * (len(CLASSES) + len(uniq))
            out["kind"].append(np.repeat(np.array([0, 1], dtype=np.int32), [len(CLASSES), len(uniq)]))
            out["key"].append(np.concatenate((np.arange(len(CLASSES)), uniq.view(np.int64))))
            out["n"].append(np.concatenate((total, n)))
        if out["lang"]:
            yield pa.RecordBatch.from_arrays(
                [pa.array(out["lang"], pa.string()), *(pa.array(np.concatenate(out[k])) for k in ("kind", "key", "n"))], names=list(out)
            )


REFERENCE = "lang string, classes array<long>, vocab array<long>, counts array<long>"


def language_references(docs: DataFrame, n_common: int = 64) -> DataFrame:
    """``(lang, classes, vocab, counts)``: class counts, hashes of the common words in order, their counts and that of the rest.

    The language "" is the pooled reference of all texts, used for null languages.
    """
    counts = materialise(
        docs.select("text", "lang")
        .mapInArrow(_collect_profile, "lang string, kind int, key long, n long")
        .groupBy("lang", "kind", "key")
        .agg(F.sum("n").alias("n")),
        "profiles",
    )
    pooled = counts.groupBy("kind", "key").agg(F.sum("n").alias("n")).select(F.lit("").alias("lang"), "kind", "key", "n")
    every = counts.where("lang != ''").unionByName(pooled)
    words = every.where("kind = 1")
    totals = words.groupBy("lang").agg(F.sum("n").alias("total"))
    # the best of each part of a language first, so that no language's words meet in one task
    part = F.pmod("key", F.lit(64))
    first = Window.partitionBy("lang", "part").orderBy(F.desc("n"), "key")
    best = words.withColumn("part", part).withColumn("place", F.row_number().over(first)).where(F.col("place") <= n_common)
    best = best.withColumn("place", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "key"))).where(F.col("place") <= n_common)
    vocab = best.groupBy("lang").agg(F.sort_array(F.collect_list(F.struct("key", "n"))).alias("w"), F.sum("n").alias("common"))
    classes = every.where("kind = 0").groupBy("lang").agg(*[F.sum(F.when(F.col("key") == i, F.col("n")).otherwise(0)).alias(f"c{i}") for i in range(len(CLASSES))])
    rows = classes.join(vocab, "lang", "left").join(totals, "lang", "left")
    none = F.array().cast("array<long>")
    rest = F.coalesce("total", F.lit(0)) - F.coalesce("common", F.lit(0))
    return materialise(
        rows.select(
            "lang", F.array(*[f"c{i}" for i in range(len(CLASSES))]).alias("classes"), F.coalesce("w.key", none).alias("vocab"),
            F.concat(F.coalesce("w.n", none), F.array(rest)).alias("counts"), F.coalesce("total", F.lit(0)).alias("total"),
        ),
        "references",
    )


def _as_arrays(classes, vocab, counts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A reference with the common words in unsigned order, as they are looked up."""
    keys, n = np.array(vocab, dtype=np.int64).view(np.uint64), np.array(counts, dtype=np.int64)
    order = np.argsort(keys)
    return np.array(classes, dtype=np.int64), keys[order], np.append(n[:-1][order], n[-1])


RESULT = T.StructType(
    [T.StructField("doc_id", T.LongType())]
    + [T.StructField(x, T.LongType()) for x in BASE]
    + [T.StructField("base_failed", T.BooleanType()), T.StructField("char_js", T.DoubleType()), T.StructField("word_js", T.DoubleType()), T.StructField("kept", T.BooleanType())]
)


RULES = {"max_char_js": 0.30, "max_word_js": 0.42, "min_chars": 200, "min_words": 100, "n_common": 64, "broadcast_languages": 256}


def assess(docs: DataFrame, **rules) -> DataFrame:
    """One row per document: the base counts, both distances and the verdict, under ``RULES`` and changes to them.

    A document is rejected if its class profile is farther than ``max_char_js``
    from its language, or its common-word profile farther than ``max_word_js``.
    Guards: a profile of fewer than ``min_chars`` code points or ``min_words``
    words is noise, so that distance is null and not judged.  Null text counts
    as empty, null or empty language as the pooled reference, repeated ids as
    separate rows, an empty table gives no rows; other columns are not read.
    """
    docs = docs.select("doc_id", "text", "lang")

    def emit(batch: pa.RecordBatch, s: Slice, columns: list[pa.Array]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([batch.column(0).slice(s.first, s.n), *columns], names=RESULT.names)

    return _judged(docs, rules, emit, RESULT)


def keep_passing(docs: DataFrame, **rules) -> DataFrame:
    """The rows of ``docs``, all columns, that ``assess`` keeps under the same rules.

    Null, empty and repeated rows, unknown languages and empty tables as there; columns of
    any other name and type pass through.  No shuffle of the texts of the large languages.
    """
    return _judged(docs, rules, lambda batch, s, columns: batch.slice(s.first, s.n).filter(columns[-1]), docs.schema)


def _judged(docs: DataFrame, rules: dict, emit, schema) -> DataFrame:
    rules = RULES | rules
    references = language_references(docs, rules["n_common"])
    top = references.where("lang != ''").orderBy(F.desc("total"), "lang").limit(rules["broadcast_languages"])
    large = {r.lang: _as_arrays(r.classes, r.vocab, r.counts) for r in top.unionByName(references.where("lang = ''")).collect()}
    known = docs.sparkSession.sparkContext.broadcast(large)
    text, lang = docs.columns.index("text"), docs.columns.index("lang")

    def by_broadcast(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for s, columns in judge(batch.column(text), batch.column(lang), known.value, rules):
                yield emit(batch, s, columns)

    if references.count() <= len(large):
        return docs.mapInArrow(by_broadcast, schema)

    def by_join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            mine = batch.column(batch.num_columns - 1).to_pylist()
            found = {r["lang"]: _as_arrays(r["classes"], r["vocab"], r["counts"]) for r in {r["lang"]: r for r in mine}.values()}
            own = pa.RecordBatch.from_arrays(batch.columns[:-1], schema=pa.schema([batch.schema.field(i) for i in range(batch.num_columns - 1)]))
            for s, columns in judge(own.column(text), own.column(lang), found, rules):
                yield emit(own, s, columns)

    names = [x for x in large if x]
    common = F.coalesce(F.col("lang"), F.lit("")).isin([*names, ""])
    rare = references.select(F.col("lang").alias("refweft_lang"), F.struct("lang", "classes", "vocab", "counts").alias("refweft_reference"))
    joined = docs.where(~common).join(rare, F.col("lang") == F.col("refweft_lang")).drop("refweft_lang")
    return docs.where(common).mapInArrow(by_broadcast, schema).unionByName(joined.mapInArrow(by_join, schema))


_NOTHING = (np.zeros(len(CLASSES), dtype=np.int64), np.zeros(0, dtype=np.uint64), np.zeros(1, dtype=np.int64))


def judge(texts: pa.Array, languages: pa.Array, known: dict, rules: dict) -> Iterator[tuple[Slice, list[pa.Array]]]:
    """Slices of ``texts`` with their result columns but doc_id, held against the references ``known``."""
    langs = languages.fill_null("").to_pylist()
    for s in slices(texts):
        base, classes = base_counts(s), class_counts(s)
        hashes, owner = s.word_hashes(lower=True), s.text_of_word()
        names = np.array(langs[s.first : s.first + s.n], dtype=object)
        char_js, word_js = np.zeros(s.n), np.zeros(s.n)
        for name in set(names):
            mine = names == name
            ref_classes, vocab, ref_words = known.get(name, _NOTHING)
            char_js[mine] = js_distance(classes[mine], ref_classes)
            chosen = mine[owner]
            place = np.minimum(np.searchsorted(vocab, hashes[chosen]), max(len(vocab) - 1, 0))
            slot = np.where(vocab[place] == hashes[chosen], place, len(vocab)) if len(vocab) else place
            rows = (np.cumsum(mine) - 1)[owner[chosen]]
            table = np.bincount(rows * (len(vocab) + 1) + slot, minlength=int(mine.sum()) * (len(vocab) + 1))
            word_js[mine] = js_distance(table.reshape(-1, len(vocab) + 1), ref_words)
        short_chars, short_words = classes.sum(axis=1) < rules["min_chars"], base["n_words"] < rules["min_words"]
        failed = (base["n_words"] < 50) | (100 * base["n_repeat_words"] > 50 * base["n_words"])
        far = (~short_chars & (char_js > rules["max_char_js"])) | (~short_words & (word_js > rules["max_word_js"]))
        yield s, [*(pa.array(base[x], pa.int64()) for x in BASE), pa.array(failed), pa.array(char_js, mask=short_chars), pa.array(word_js, mask=short_words), pa.array(~failed & ~far)]
