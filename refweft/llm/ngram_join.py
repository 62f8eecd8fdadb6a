"""N-gram Jaccard self-join with rare-first prefix, length, positional and suffix filters.

Texts with equal shingle sets are one *set* from the start.  Each set indexes the
rarest part of its shingles; sets that share an indexed shingle and pass the
filters are candidates, and each candidate pair is verified once on whole texts.

What is returned is the components of the similarity graph, which needs every
link between different components but not every link inside one.  So pairs are
tried in two rounds: first each set against two hubs of each shared shingle (linear
in the index), then, exactly, every remaining pair whose two sets are still in
different components.  A group of n near copies thus costs a multiple of n, not
n squared, and no link that matters is lost.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from refweft.llm.components import components
from refweft.llm.store import materialise, release, row_key
from refweft.llm.words import Slice, gram_hashes, mix64, slices

SKETCH = 1 << 17  # counters of the frequency sketch, whatever the input's size
PARTS = 32  # ranges of the token universe in the suffix filter
HOT_SHARE, LANES = 2_000, 64  # at most 2,000 counters are hot; their shingles are dealt to 64 join keys


def shingle_sets(s: Slice, k: int, lower: bool) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text of a slice."""
    words = s.word_hashes(lower=lower)
    grams = gram_hashes(words, k)
    for i in range(s.n):
        a, b = s.word_bounds[i], s.word_bounds[i + 1]
        if b - a >= k:
            yield np.unique(grams[a : b - k + 1])
        elif b > a:
            yield gram_hashes(words[a:b], int(b - a))
        else:
            yield grams[:0]


def set_key(tokens: np.ndarray) -> int:
    """Order-free 64-bit key of a set; with the set's size it stands for the set.

    Two sets of one size share a key with a chance of 2**-64 a pair.
    """
    with np.errstate(over="ignore"):
        x = mix64(tokens ^ np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64)
    return int(np.int64(mix64(np.array([x], dtype=np.uint64)).view(np.int64)[0]))


def _describe(k: int, lower: bool):
    """Pass 1: (doc_id, id0, text_hash, n, key) for each text, and counts of shingles seen twice or more in a batch (slot in doc_id)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counters = np.zeros(SKETCH, dtype=np.int64)
        names = ["is_count", "doc_id", "id0", "text_hash", "n", "key"]
        for batch in batches:
            sizes, keys, tokens = [], [], []
            for s in slices(batch.column(3)):
                for x in shingle_sets(s, k, lower):
                    sizes.append(len(x))
                    keys.append(set_key(x) if len(x) else 0)
                    tokens.append(x)
            if tokens:
                every = np.sort(np.concatenate(tokens))
                first = np.flatnonzero(np.concatenate(([True], every[1:] != every[:-1])))
                n = np.diff(np.append(first, len(every)))
                often = n > 1
                np.add.at(counters, (every[first[often]] % np.uint64(SKETCH)).astype(np.int64), n[often])
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(batch.num_rows, dtype=bool)), *batch.columns[:3], pa.array(sizes, pa.int64()), pa.array(keys, pa.int64())], names=names)
        slot = np.flatnonzero(counters)
        none = pa.nulls(len(slot), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(np.ones(len(slot), dtype=bool)), pa.array(slot), none, none, pa.array(counters[slot]), none], names=names)

    return run


def prefix_length(n: int, num: int, den: int) -> int:
    """Shingles a set of size n must index so that no similar set is missed."""
    return n - -(-num * n // den) + 1


def _index(k: int, lower: bool, num: int, den: int, counts):
    """Pass 2: the rarest shingles of each set with their place and lane.

    A shingle whose counter holds more than one in ``HOT_SHARE`` of all counts is
    hot: its rows are dealt to lanes 1 to ``LANES`` by set; lane 0 is for all others.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        often = counts.value
        hot = often * HOT_SHARE > often.sum()
        seen: set[int] = set()
        for batch in batches:
            out = []
            for s in slices(batch.column(0)):
                for x in shingle_sets(s, k, lower):
                    n = len(x)
                    if not n or (key := set_key(x)) in seen:
                        continue
                    if len(seen) < 200_000:  # only saves repeated rows; the distinct below is what counts
                        seen.add(key)
                    most = prefix_length(n, num, den)
                    weight = often[(x % np.uint64(SKETCH)).astype(np.int64)]
                    if most < n:  # equal weights keep the order of the hashes, as x is sorted
                        part = np.sort(np.argpartition(weight, most - 1)[:most]) if not weight.any() else np.argsort(weight, kind="stable")[:most]
                    else:
                        part = np.argsort(weight, kind="stable")
                    if not weight.any():
                        part = np.arange(most)
                    lane = np.where(hot[(x[part] % np.uint64(SKETCH)).astype(np.int64)], 1 + key % LANES, 0).astype(np.int32)
                    out.append((x[part].view(np.int64), np.full(most, key), np.full(most, n), np.arange(most), lane))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([o[i] for o in out])) for i in range(5)], names=["token", "key", "n", "place", "lane"])

    return run


def similar(x: np.ndarray, y: np.ndarray, num: int, den: int) -> bool:
    """Whether den * |x & y| >= num * |x | y| for sorted distinct arrays."""
    if min(len(x), len(y)) * den < num * max(len(x), len(y)):
        return False
    small, large = (x, y) if len(x) <= len(y) else (y, x)
    at = np.searchsorted(large, small)
    shared = int((large[np.minimum(at, len(large) - 1)] == small).sum()) if len(large) else 0
    return den * shared >= num * (len(x) + len(y) - shared)


def _verify(k: int, lower: bool, num: int, den: int):
    """Rows sorted by (hub, lane, role): a hub's text, then the texts to hold against it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, hub = None, None
        for batch in batches:
            hubs, members, roles = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            a, b = [], []
            for s in slices(batch.column(3)):
                for i, x in enumerate(shingle_sets(s, k, lower), s.first):
                    if roles[i] == 0:
                        current, hub = hubs[i], x
                    elif current == hubs[i] and similar(hub, x, num, den):
                        a.append(current)
                        b.append(members[i])
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return run


def _parts(k: int, lower: bool):
    """Counts of each set's shingles by range of the token universe."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for s in slices(batch.column(1)):
                for x in shingle_sets(s, k, lower):
                    rows.append(np.bincount((x >> np.uint64(59)).astype(np.int64), minlength=PARTS).tolist())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(rows, pa.list_(pa.int32()))], names=["key", "text", "n", "parts"])

    return run


def _passes(num: int, den: int) -> Column:
    """Length and positional filter of two index rows l and r that share a token.

    ``place`` is the token's rank in its whole set in the common rare-first order.
    It is enough that a similar pair passes at its first common token: nothing
    before that one is shared, so the overlap is at most the lesser remainder of
    the full sizes.  That token lies in both prefixes.
    """
    small, large = F.least("l.n", "r.n"), F.greatest("l.n", "r.n")
    best = F.least(F.col("l.n") - F.col("l.place"), F.col("r.n") - F.col("r.place"))
    return (small * den >= large * num) & (best * (den + num) >= (F.col("l.n") + F.col("r.n")) * num)


def jaccard_components(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100, lower: bool = True, lane_rows: int = 500) -> DataFrame:
    """One row per document: ``doc_id``, ``n_shingles``, ``component_id``, ``n_copies``.

    Two documents are linked when den * |A & B| >= num * |A | B| for their sets of
    distinct k-word shingles (a text with fewer words is one shingle); the
    component is named by its least doc_id.  ``n_copies`` counts the documents
    with an equal set.  Null or empty text has the empty set, is its own component
    and links with nothing.  Every row is a document: rows that repeat a doc_id
    are compared by their own texts, and rows with a null doc_id take part too; a
    component of such rows only has a null name.  An empty table gives no rows;
    other columns are not read.
    """
    return _components(docs, k, num, den, lower, lane_rows).select("doc_id", "n_shingles", "component_id", "n_copies")


def one_per_component(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100, **options) -> DataFrame:
    """The rows of ``docs``, all columns, but of each component only those of its least doc_id.

    Rows equal in id and shingles all stay, as they are one document; rows of a
    component without any id all stay, and so do null and empty texts.
    """
    found = _components(docs, k, num, den, **options)
    gone = found.where("component_id is not null and not (doc_id <=> component_id)").select("id0", "text_hash").distinct()
    rows = docs.select(F.struct(*docs.columns).alias("row"), *row_key(docs))
    return rows.join(gone, ["id0", "text_hash"], "left_anti").select("row.*")


def _components(docs: DataFrame, k: int, num: int, den: int, lower: bool = True, lane_rows: int = 500) -> DataFrame:
    spark = docs.sparkSession
    docs = docs.select("doc_id", *row_key(docs), "text")
    seen = materialise(docs.mapInArrow(_describe(k, lower), "is_count boolean, doc_id long, id0 long, text_hash long, n long, key long"), "described")
    counters = np.zeros(SKETCH, dtype=np.int64)
    for slot, n in seen.where("is_count").groupBy("doc_id").agg(F.sum("n")).collect():  # at most SKETCH rows
        counters[slot] = n
    counts = spark.sparkContext.broadcast(counters)
    sets = seen.where("not is_count").drop("is_count")
    # id0 and text_hash of one row of each set stand for its text
    reps = materialise(sets.where("n > 0").groupBy("key", "n").agg(F.min("doc_id").alias("rep"), F.min("id0").alias("id0"), F.min_by("text_hash", "id0").alias("text_hash"), F.count("*").alias("n_copies")), "sets")

    rows = docs.select("text").mapInArrow(_index(k, lower, num, den, counts), "token long, key long, n long, place long, lane int").repartition("token", "lane").dropDuplicates(["token", "lane", "key", "n"])
    shared = rows.withColumn("sets", F.count("*").over(Window.partitionBy("token", "lane"))).where("sets > 1 or lane > 0").drop("sets")
    # how many prefix shingles no other set indexes: one may still lie in another set past its prefix, so this only chooses hubs
    alone = F.col("n") - F.ceil(F.col("n") * num / den) + 1 - F.count("*").over(Window.partitionBy("key", "n"))
    index = materialise(shared.withColumn("alone", alone), "index")
    busy = reps.join(index.select("key", "n").distinct(), ["key", "n"]).select("id0", "text_hash", "key", "n")
    # what grows with the corpus is not broadcast, so texts meet ids by a merge join at every size
    texts = docs.join(busy.hint("merge"), ["id0", "text_hash"]).dropDuplicates(["id0", "text_hash"]).select("key", "text", "n").mapInArrow(_parts(k, lower), "key long, text string, n long, parts array<int>")
    texts = materialise(texts, "texts")

    hubs = materialise(_hub_pairs(index, num, den), "hub_pairs")
    links = materialise(_linked(texts, hubs, k, lower, num, den, lane_rows), "links")
    rest = materialise(_remaining_pairs(index, components(links), num, den).join(hubs, ["a", "b"], "left_anti"), "pairs")
    more = materialise(_linked(texts, rest, k, lower, num, den, lane_rows), "links")
    label = components(links.unionByName(more))
    named = reps.join(label.withColumnRenamed("node", "key"), "key", "left").withColumn("label", F.coalesce("label", "key"))
    least = named.groupBy("label").agg(F.min("rep").alias("component_id"))
    named = materialise(named.join(least, "label").select("key", "n", "component_id", "n_copies"), "named")
    release(index, texts, hubs, links, rest, more)
    return sets.join(named, ["key", "n"], "left").select(
        "doc_id", "id0", "text_hash", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"), F.coalesce("n_copies", F.lit(1)).alias("n_copies")
    )


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("l.key").alias("a"), F.col("r.key").alias("b")).distinct()


def _hub_pairs(index: DataFrame, num: int, den: int) -> DataFrame:
    """Each set of a token against two hubs of it: the set with the least of its own, and one by hash.

    In a group of near copies the first is the copy with the fewest edits, which
    the others resemble more than they resemble each other.
    """
    whole = F.struct("n", "key", "place")
    hubs = index.groupBy("token").agg(F.min_by(whole, F.struct(F.col("alone") / F.col("n"), F.xxhash64("key"))).alias("h0"), F.min_by(whole, F.xxhash64("key")).alias("h1"), F.max("lane").alias("last"))
    hubs = hubs.select("token", _lanes(F.col("last")).alias("lane"), F.array_distinct(F.array("h0", "h1")).alias("h")).select("token", "lane", F.explode("h").alias("h")).select("token", "lane", "h.*")
    return _ordered(hubs.alias("l").join(index.alias("r"), ["token", "lane"]).where((F.col("l.key") != F.col("r.key")) & _passes(num, den)))


def _lanes(last: Column) -> Column:
    """The lanes of a token as rows: 0 alone, or those of a hot one."""
    return F.explode(F.when(last == 0, F.array(F.lit(0))).otherwise(F.sequence(F.lit(1), F.lit(LANES))))


def _remaining_pairs(index: DataFrame, labels: DataFrame, num: int, den: int) -> DataFrame:
    """All candidate pairs between different components.

    At each token the rows outside its largest component meet all rows: of two
    rows in different components at least one is outside.  The rows outside of a
    hot token go to each of its lanes, where a part of all its rows is.
    """
    rows = index.join(labels.select(F.col("node").alias("key"), "label"), "key", "left").withColumn("comp", F.coalesce("label", "key")).drop("label")
    rows = materialise(rows, "rows")
    main = rows.groupBy("token", "comp").agg(F.count("*").alias("c"), F.max("lane").alias("last")).groupBy("token").agg(F.max(F.struct("c", "comp")).alias("m"), F.count("*").alias("comps"), F.max("last").alias("last"))
    main = main.where("comps > 1").select("token", F.col("m.comp").alias("main"), _lanes(F.col("last")).alias("lane"))
    few = rows.join(main, ["token", "lane"]).where("comp != main")
    few = few.select("token", "key", "n", "place", "comp", "main", _lanes(F.col("lane")).alias("lane"))
    apart = (F.col("l.comp") != F.col("r.comp")) & ((F.col("r.comp") == F.col("l.main")) | (F.col("l.key") < F.col("r.key")))
    return _ordered(few.alias("l").join(rows.alias("r"), ["token", "lane"]).where(apart & _passes(num, den)))


def _linked(texts: DataFrame, pairs: DataFrame, k: int, lower: bool, num: int, den: int, lane_rows: int) -> DataFrame:
    """The pairs (hub a, set b) that are similar, decided on whole texts.

    The suffix filter bounds the overlap by the smaller count in each range of
    the token universe before any text is paired.  A hub's texts are spread over
    lanes of about ``lane_rows`` rows and streamed past the hub in key order.
    """
    sides = {x: texts.select(F.col("key").alias(x), F.col("n").alias("n_" + x), F.col("parts").alias("parts_" + x)) for x in "ab"}
    bound = F.aggregate(F.zip_with("parts_a", "parts_b", lambda x, y: F.least(x, y)), F.lit(0), lambda t, x: t + x)
    named = pairs.join(sides["a"], "a").join(sides["b"], "b").where(bound * (den + num) >= (F.col("n_a") + F.col("n_b")) * num).select("a", "b")
    named = materialise(named, "filtered")
    load = named.groupBy("a").agg(F.ceil(F.count("*") / lane_rows).cast("int").alias("lanes"))
    named = named.join(load, "a").withColumn("lane", F.pmod(F.xxhash64("b"), "lanes").cast("int"))
    text = texts.select("key", "text")
    members = named.hint("merge").join(text.withColumnRenamed("key", "b"), "b").select("a", "b", F.lit(1).alias("role"), "text", "lane")
    lanes = load.select("a", F.explode(F.sequence(F.lit(0), F.col("lanes") - 1)).alias("lane"))
    hubs = lanes.join(text.withColumnRenamed("key", "a"), "a").select("a", F.col("a").alias("b"), F.lit(0).alias("role"), "text", "lane")
    rows = hubs.unionByName(members).repartition("a", "lane").sortWithinPartitions("a", "lane", "role", "b")
    return rows.select("a", "b", "role", "text").mapInArrow(_verify(k, lower, num, den), "a long, b long")
