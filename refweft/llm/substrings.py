"""Substring dedup with a log-structured fingerprint index.

Of every ``window`` consecutive words one anchor is chosen by content alone (the
least hash among its shorter grams), so equal windows choose equal anchors and
only about a tenth of the positions is indexed.  Each batch of documents is
merge-joined with the sorted runs of those before it, which tells the anchors
that now occur twice; then it becomes a run itself, and full runs of one level
are compacted into one of the next.  Anchors that occur once prove their windows
unique.  The windows of the others are verified on the texts by 96 bits of hash.

A run has one row a fingerprint, so a passage that a third of all documents
share is one row there, and its postings are known without meeting.
"""

from __future__ import annotations

import hashlib
import json
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from refweft.llm.store import keep_frequent, materialise, new_dir, release, remove, row_key
from refweft.llm.words import Slice, gram_hashes, slices

_TOP = np.uint64(0xFFFFFFFFFFFFFFFF)


def _sliding(x: np.ndarray, w: int, pick) -> np.ndarray:
    """pick over each run of w values, len(x) - w + 1 of them."""
    done, out = 1, x
    while 2 * done <= w:
        out = pick(out[: len(out) - done], out[done:])
        done *= 2
    rest = w - done
    return pick(out[: len(out) - rest], out[rest:]) if rest else out


class Windows:
    """The windows of a slice: gram hashes, least gram per window, which windows lie in one text."""

    def __init__(self, s: Slice, window: int, gram: int):
        self.words = s.word_hashes()
        self.grams = gram_hashes(self.words, gram)
        self.reach = window - gram + 1
        n = len(self.words) - window + 1
        if n <= 0:
            self.inside = np.zeros(0, dtype=bool)
            return
        owner = s.text_of_word()
        self.inside = owner[:n] == owner[window - 1 :]
        self.least = _sliding(self.grams, self.reach, np.minimum)

    def anchors(self) -> np.ndarray:
        """Positions of grams that are the least one of some window."""
        if not self.inside.any():
            return np.zeros(0, dtype=np.int64)
        pad = np.zeros(self.reach - 1, dtype=np.uint64)
        best = _sliding(np.concatenate((pad, np.where(self.inside, self.least, np.uint64(0)), pad)), self.reach, np.maximum)
        return np.flatnonzero(best == self.grams)

    def suspects(self, flagged: np.ndarray) -> np.ndarray:
        """Windows whose least gram stands at a flagged position."""
        if not self.inside.any():
            return np.zeros(0, dtype=np.int64)
        only = np.full(len(self.grams), _TOP)
        only[flagged] = self.grams[flagged]
        return np.flatnonzero(self.inside & (_sliding(only, self.reach, np.minimum) == self.least))


def _sequence_keys(s: Slice, words: np.ndarray) -> np.ndarray:
    """A 64-bit key of each text's word sequence; with the word count it stands for the sequence."""
    return np.array([gram_hashes(words[a:b], int(b - a))[0] if b > a else 0 for a, b in zip(s.word_bounds[:-1], s.word_bounds[1:], strict=True)], dtype=np.uint64).view(np.int64)


def _joined(s: Slice) -> tuple[np.ndarray, np.ndarray]:
    """All words with one space after each, and the bounds of the texts in that."""
    after = np.zeros(len(s.data) + 1, dtype=np.int64)
    keep = s.inside
    # a word's own bytes, then one space: place each byte by the bytes and words before it
    np.cumsum(keep, out=after[1:])
    lengths = s.ends - s.starts
    out = np.full(int(lengths.sum()) + len(lengths), 32, dtype=np.uint8)
    at = np.flatnonzero(keep)
    out[np.arange(len(at)) + np.repeat(np.arange(len(lengths)), lengths)] = s.data[at]
    return out, after[s.bounds] + s.word_bounds


def _digests(s: Slice) -> list[str]:
    out, bounds = _joined(s)
    return [hashlib.sha256(out[a : max(a, b - 1)]).hexdigest() for a, b in zip(bounds[:-1], bounds[1:], strict=True)]


DESCRIBED = "doc_id long, id0 long, text_hash long, key long, n_words long, sha256 string, fps array<long>, places array<int>"


def _describe(window: int, gram: int):
    """Per text: key of its word sequence, word count, digest, anchors and their places.

    Anchors are left out where this task has given them for an equal sequence;
    this only saves rows, repeated ones do no harm.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            for s in slices(batch.column(3)):
                w = Windows(s, window, gram)
                keys, at = _sequence_keys(s, w.words), w.anchors()
                fresh = np.ones(s.n, dtype=bool)
                for i, k in enumerate(keys.tolist()):
                    if k in seen:
                        fresh[i] = False
                    elif len(seen) < 500_000:
                        seen.add(k)
                owner = s.text_of_word()[at]
                at, owner = at[fresh[owner]], owner[fresh[owner]]
                bounds = pa.array(np.searchsorted(owner, np.arange(s.n + 1)).astype(np.int32))
                fps = pa.ListArray.from_arrays(bounds, pa.array(w.grams[at].view(np.int64)) if len(at) else pa.array([], pa.int64()))
                places = pa.ListArray.from_arrays(bounds, pa.array((at - s.word_bounds[owner]).astype(np.int32)))
                mine = batch.slice(s.first, s.n)
                yield pa.RecordBatch.from_arrays(
                    [*mine.columns[:3], pa.array(keys), pa.array(s.word_counts, pa.int64()), pa.array(_digests(s)), fps, places],
                    names=["doc_id", "id0", "text_hash", "key", "n_words", "sha256", "fps", "places"],
                )

    return run


SHARE = 1000
RUN = "fp long, key long, place int, many boolean, n long"


class FingerprintIndex:
    """Sorted immutable runs below one shared folder: one row a fingerprint.

    A row has a posting (key, place) of the fingerprint, whether it has more
    (``many``), and how many rows gave it.  Runs are tables bucketed and sorted by
    fingerprint, so a batch is joined with each by merging buckets, without a
    shuffle of the run.  ``append`` tells which postings a batch makes repeated,
    its own and older ones, and adds the run; ``fanout`` runs of a level are
    merged into one of the next, and deleted once the manifest names the new one.
    The manifest lists the runs, so an index can be reopened.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, fanout: int = 2, buckets: int | None = None):
        self.spark, self.path, self.fanout = spark, path or new_dir(spark, "fingerprints"), fanout
        self.buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.runs: list[tuple[int, str]] = []
        self.steps = 0
        self.hot: set[int] = set()  # fingerprints that had more than one in SHARE of a batch's rows, fewer than SHARE a batch

    @classmethod
    def reopen(cls, spark: SparkSession, path: str, fanout: int = 2) -> FingerprintIndex:
        last = max((json.loads(r.value) for r in spark.read.text(f"{path}/manifest").collect()), key=lambda t: t["step"])
        index = cls(spark, path, fanout, last["buckets"])
        index.runs, index.steps = [tuple(x) for x in last["runs"]], last["step"]
        for _, name in index.runs:
            spark.sql(f"create table if not exists {name} ({RUN}) using parquet clustered by (fp) sorted by (fp) into {index.buckets} buckets location '{path}/{name}'")
        return index

    def run(self, name: str) -> DataFrame:
        return self.spark.table(name)

    def append(self, postings: DataFrame) -> DataFrame:
        """Add the batch's postings (fp, key, place); returns the (key, place) it makes repeated, with duplicates.

        A fingerprint is repeated if two different postings have it; rows that
        repeat one posting are one.  Of a fingerprint that was repeated before,
        only the batch's postings are returned.
        """
        name = self._write(
            postings.groupBy("fp")
            .agg(F.min("key").alias("key"), F.max("key").alias("k2"), F.min("place").alias("place"), F.max("place").alias("p2"), F.count("*").alias("n"))
            .select("fp", "key", "place", ((F.col("key") != F.col("k2")) | (F.col("place") != F.col("p2"))).alias("many"), "n")
        )
        batch, found = self.run(name), []
        for _, older in self.runs:
            r = self.run(older).select("fp", F.col("key").alias("k"), F.col("place").alias("p"), F.col("many").alias("m"))
            same = ~F.col("many") & ~F.col("m") & (F.col("key") == F.col("k")) & (F.col("place") == F.col("p"))
            hit = batch.join(r.hint("merge"), "fp").where(~same)
            one, old = F.when(~F.col("many"), F.struct("key", "place")), F.when(~F.col("m"), F.struct(F.col("k").alias("key"), F.col("p").alias("place")))
            found.append(hit.select(F.explode(F.array_compact(F.array(one, old))).alias("x")).select("x.*"))
        many = batch.where("many").select("fp", "n")
        total = batch.agg(F.sum("n")).first()[0] or 0
        self.hot |= {r.fp for r in many.where(F.col("n") * SHARE > total).select("fp").collect()}
        found.append(keep_frequent(postings, many, ["fp"], total, SHARE).select("key", "place"))
        out = found[0]
        for x in found[1:]:
            out = out.unionByName(x)
        out = materialise(out, "repeated")
        self.runs.append((0, name))
        self._compact()
        return out

    def _compact(self) -> None:
        old = []
        for level in range(64):
            same = [x for at, x in self.runs if at == level]
            if len(same) < self.fanout:
                break
            merged = self.run(same[0])
            for x in same[1:]:
                merged = _merged(merged, self.run(x))
            fresh = self._write(merged)
            self.runs = [r for r in self.runs if r[1] not in same] + [(level + 1, fresh)]
            old += same
        told = json.dumps({"step": self.steps, "buckets": self.buckets, "runs": self.runs})
        self.spark.createDataFrame([(told,)], "value string").coalesce(1).write.mode("append").text(f"{self.path}/manifest")
        for name in old:
            self._drop(name)

    def _write(self, rows: DataFrame) -> str:
        self.steps += 1
        name = f"run_{uuid.uuid4().hex}"
        rows.write.bucketBy(self.buckets, "fp").sortBy("fp").option("path", f"{self.path}/{name}").saveAsTable(name)
        return name

    def _drop(self, name: str) -> None:
        self.spark.sql(f"drop table if exists {name}")
        remove(self.spark, f"{self.path}/{name}")

    def drop(self) -> None:
        """Delete the index."""
        for _, name in self.runs:
            self._drop(name)
        remove(self.spark, self.path)


def _merged(a: DataFrame, b: DataFrame) -> DataFrame:
    """Two runs as one: a full merge join of equal buckets."""
    b = b.select("fp", F.col("key").alias("k"), F.col("place").alias("p"), F.col("many").alias("m"), F.col("n").alias("c"))
    differ = F.coalesce((F.col("key") != F.col("k")) | (F.col("place") != F.col("p")), F.lit(False))
    many = F.coalesce("many", F.lit(False)) | F.coalesce("m", F.lit(False)) | differ
    return a.join(b.hint("merge"), "fp", "full").select(
        "fp", F.coalesce("key", "k").alias("key"), F.coalesce("place", "p").alias("place"), many.alias("many"), (F.coalesce("n", F.lit(0)) + F.coalesce("c", F.lit(0))).alias("n")
    )


def _window_rows(window: int, gram: int, hot: set[int], wanted: bool):
    """Hashed windows that hang on flagged anchors, those of hot anchors only or those of all others."""
    often = np.array(sorted(hot), dtype=np.int64).view(np.uint64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            flags = batch.column(2)
            bounds = np.asarray(flags.offsets) - flags.offsets[0].as_py()
            places = flags.flatten().to_numpy(zero_copy_only=False)
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            for s in slices(batch.column(1)):
                w = Windows(s, window, gram)
                mine = places[bounds[s.first] : bounds[s.first + s.n]]
                at = w.suspects(mine + np.repeat(s.word_bounds[:-1], np.diff(bounds[s.first : s.first + s.n + 1])))
                if len(at):
                    at = at[np.isin(w.least[at], often) == wanted]
                if not len(at):
                    continue
                owner = s.text_of_word()[at]
                full = gram_hashes(w.words, window)[at]
                check = gram_hashes(s.word_hashes(seed=2), window, seed=2)[at]
                place = (at - s.word_bounds[owner]).astype(np.uint64)
                packed = (check & ~np.uint64(0xFFFFFFFF)) | place
                yield pa.RecordBatch.from_arrays([pa.array(full.view(np.int64)), pa.array(packed.view(np.int64)), pa.array(keys[s.first + owner])], names=["fp", "packed", "key"])

    return run


def _cut(window: int):
    """Remove what the repeated windows cover from each text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans = batch.column(2)
            bounds = np.asarray(spans.offsets) - spans.offsets[0].as_py()
            places = spans.flatten().to_numpy(zero_copy_only=False)
            removed, digests, kept = [], [], []
            for s in slices(batch.column(1)):
                mine = places[bounds[s.first] : bounds[s.first + s.n]] + np.repeat(s.word_bounds[:-1], np.diff(bounds[s.first : s.first + s.n + 1]))
                step = np.zeros(len(s.starts) + 1, dtype=np.int64)
                np.add.at(step, mine, 1)
                np.add.at(step, mine + window, -1)
                gone = np.cumsum(step)[:-1] > 0
                for i in range(s.n):
                    a, b = s.word_bounds[i], s.word_bounds[i + 1]
                    stay = a + np.flatnonzero(~gone[a:b])
                    words = b" ".join(s.data[x:y].tobytes() for x, y in zip(s.starts[stay], s.ends[stay], strict=True))
                    removed.append(int(b - a - len(stay)))
                    digests.append(hashlib.sha256(words).hexdigest())
                    breaks = np.flatnonzero(np.diff(stay) > 1)  # kept runs keep their own white space
                    opens, closes = s.starts[stay[np.append(0, breaks + 1)]] if len(stay) else [], s.ends[stay[np.append(breaks, -1)]] if len(stay) else []
                    kept.append(b" ".join(s.data[x:y].tobytes() for x, y in zip(opens, closes, strict=True)).decode("utf-8", "replace"))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(removed, pa.int64()), pa.array(digests), pa.array(kept)], names=["key", "n_removed", "kept_sha256", "kept_text"])

    return run


def repeated_spans(texts: DataFrame, window: int, gram: int, hot: set[int] = frozenset()) -> DataFrame:
    """``(key, places)``: starts of windows that occur twice or more in ``texts`` (key, text, places).

    ``places`` gives the repeated anchors of a text; only windows that hang on
    those are hashed.  A window that many texts share has an anchor that many
    share: windows of the ``hot`` anchors are counted before they meet, and
    very common ones are known by a list; the others meet by window.
    """
    def hashed(wanted: bool) -> DataFrame:
        rows = texts.select("key", "text", "places").mapInArrow(_window_rows(window, gram, hot, wanted), "fp long, packed long, key long")
        return rows.withColumn("hi", F.shiftright("packed", 32))

    rows = hashed(False).withColumn("n", F.count("*").over(Window.partitionBy("fp", "hi"))).where("n > 1").select("key", "packed")
    if hot:
        common = materialise(hashed(True), "windows")
        often = materialise(common.groupBy("fp", "hi").agg(F.count("*").alias("n")).where("n > 1"), "often")
        total = often.agg(F.sum("n")).first()[0] or 0
        rows = rows.unionByName(keep_frequent(common, often, ["fp", "hi"], total, SHARE).select("key", "packed"))
    return rows.groupBy("key").agg(F.collect_list(F.col("packed").bitwiseAND(F.lit(0xFFFFFFFF)).cast("int")).alias("places"))


def remove_repeats(docs: DataFrame, window: int = 50, gram: int = 16, batches: int = 3, fanout: int = 2) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_words, n_removed, kept_sha256, kept_text (null if nothing is removed).

    A word goes if a window of ``window`` words that covers it starts anywhere
    else in ``docs``, be it the same document; all copies go alike.  Documents
    with one word sequence are handled once: with two or more of them and at
    least ``window`` words, all their words go.  Texts are told apart by their
    words, not by doc_id: rows with a null or repeated doc_id are texts like all
    others.  Null or empty text has no words and keeps the digest of the empty
    string; an empty table gives no rows; other columns are not read.

    The documents pass through a log-structured index in ``batches`` batches, by
    a hash of their words; runs are compacted when ``fanout`` of a level are there.
    """
    return _judged(docs, window, gram, batches, fanout).select("doc_id", "n_words", "n_removed", "kept_sha256", "kept_text")


def without_repeats(docs: DataFrame, window: int = 50, **options) -> DataFrame:
    """The rows of ``docs``, all columns, with the repeated words cut from ``text``.

    Rows left without words go; a row of which nothing is cut stays as it is, be
    it null or empty, and n_chars follows the text where there is that column.
    Columns of any other name pass through.
    """
    cut = _judged(docs, window, **options).where("kept_text is not null").select("id0", "text_hash", "kept_text").dropDuplicates(["id0", "text_hash"])
    rows = docs.select(F.struct(*docs.columns).alias("row"), *row_key(docs)).join(cut, ["id0", "text_hash"], "left").where("kept_text is null or kept_text != ''")
    row = F.col("row").withField("text", F.coalesce("kept_text", "row.text"))
    if "n_chars" in docs.columns:
        row = row.withField("n_chars", F.when(F.col("kept_text").isNull(), F.col("row.n_chars")).otherwise(F.length("kept_text").cast(docs.schema["n_chars"].dataType)))
    return rows.select(row.alias("row")).select("row.*")


def _judged(docs: DataFrame, window: int, gram: int = 16, batches: int = 3, fanout: int = 2) -> DataFrame:
    spark = docs.sparkSession
    described = docs.select("doc_id", *row_key(docs), "text").mapInArrow(_describe(window, gram), DESCRIBED)
    folder = new_dir(spark, "described")
    described.withColumn("batch", F.pmod("key", F.lit(batches)).cast("int")).write.partitionBy("batch").parquet(folder)
    described = spark.read.schema(f"{DESCRIBED}, batch int").parquet(folder)
    groups = described.where(F.col("n_words") >= window).groupBy("key", "n_words").agg(F.min("id0").alias("id0"), F.min_by("text_hash", "id0").alias("text_hash"), F.count("*").alias("copies"))
    groups = materialise(groups, "groups")

    index, repeated = FingerprintIndex(spark, fanout=fanout), []
    for b in range(batches):
        postings = described.where(F.col("batch") == b).select("key", F.explode(F.arrays_zip("fps", "places")).alias("x")).select(F.col("x.fps").alias("fp"), "key", F.col("x.places").alias("place"))
        repeated.append(index.append(postings))
    flagged = repeated[0]
    for x in repeated[1:]:
        flagged = flagged.unionByName(x)
    flagged = flagged.groupBy("key").agg(F.collect_set("place").alias("places"))
    flagged = materialise(groups.join(flagged, "key"), "flagged")
    release(*repeated)
    index.drop()
    # a row's id and text hash stand for its text, so one row a sequence is read again
    texts = docs.select(*row_key(docs), "text").join(flagged.hint("merge"), ["id0", "text_hash"]).dropDuplicates(["id0", "text_hash"])
    texts = materialise(texts.select("key", "text", "places", "copies"), "texts")
    spans = materialise(repeated_spans(texts, window, gram, index.hot), "spans")
    cut = (
        texts.where("copies = 1").select("key", "text").join(spans.hint("merge"), "key").select("key", "text", "places")
        .mapInArrow(_cut(window), "key long, n_removed long, kept_sha256 string, kept_text string")
    )
    whole = groups.where("copies > 1").select("key", F.col("n_words").alias("n_removed"), F.lit(hashlib.sha256(b"").hexdigest()).alias("kept_sha256"), F.lit("").alias("kept_text"))
    fate = materialise(cut.unionByName(whole), "fate")
    release(texts, spans)
    return described.join(fate, "key", "left").select(
        "doc_id", "id0", "text_hash", "n_words", F.coalesce("n_removed", F.lit(0)).cast("long").alias("n_removed"), F.coalesce("kept_sha256", "sha256").alias("kept_sha256"), "kept_text"
    )
