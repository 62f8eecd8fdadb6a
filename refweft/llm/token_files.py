"""Token-id output: flat unsigned integer files with 64-bit document offsets.

A shard is two files.  ``.bin`` holds the ids of its documents one after the
other, little-endian, two bytes each if the vocabulary fits, else four.  ``.idx``
is a header of five 64-bit integers (magic, bytes per id, documents, ids, 0), then
the doc_ids, a byte per document that is 1 for a null doc_id, padding to eight
bytes, and documents + 1 offsets into ``.bin``, counted in ids.  Shards ascend in
doc_id; the global place of a document is its shard's base, a prefix sum of the
shards' totals, plus its offset.
"""

from __future__ import annotations

import mmap
import os
import shutil
import sys
import tempfile
import types
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from refweft.llm.store import local_path, materialise, new_dir, open_shared, publish
from refweft.llm.words import Slice, slices, span_hashes

MAGIC = 0x31_58_44_49_4B_4F_54  # "TOKIDX1"
_ASCII_SPACE = np.zeros(256, dtype=bool)
_ASCII_SPACE[[*range(9, 14), *range(28, 33)]] = True
_ALNUM = np.zeros(256, dtype=bool)
_ALNUM[[*range(48, 58), *range(65, 91), *range(97, 123)]] = True
_MARK = np.zeros(256, dtype=bool)
_MARK[33:127] = True
_MARK &= ~_ALNUM


def _spaces(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per byte of UTF-8: whether a white-space character ends there, and whether one starts there."""
    ends = _ASCII_SPACE[data]
    starts = ends.copy()
    if len(data) > 2 and np.isin(data, (0xC2, 0xE1, 0xE2, 0xE3)).any():
        a, b, c = data[:-2], data[1:-1], data[2:]
        two = (data[:-1] == 0xC2) & ((data[1:] == 0x85) | (data[1:] == 0xA0))
        three = (
            ((a == 0xE1) & (b == 0x9A) & (c == 0x80))
            | ((a == 0xE2) & (b == 0x80) & (((c >= 0x80) & (c <= 0x8A)) | (c == 0xA8) | (c == 0xA9) | (c == 0xAF)))
            | ((a == 0xE2) & (b == 0x81) & (c == 0x9F))
            | ((a == 0xE3) & (b == 0x80) & (c == 0x80))
        )
        ends[1:] |= two
        starts[:-1] |= two
        ends[2:] |= three
        starts[:-2] |= three
    return ends, starts


class PieceEncoder:
    """Encodes texts through the tokenizers library, each distinct piece once.

    A byte-level BPE never merges across the bounds of its pre-tokens.  So a text
    may be cut before a single space between two non-space characters, around a
    single line end between two such, and between an ASCII letter or digit and a
    mark after it.  A text that holds the string of an added token (such as an
    end mark) is not cut, since the library takes those out first.  Pieces are
    told apart by a 64-bit hash that includes their length.  Known ones are kept
    in flat arrays of about 20 bytes a piece; at ``limit`` pieces the table
    starts anew.
    """

    def __init__(self, path: str, dtype: np.dtype, limit: int = 3_000_000):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.added = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.dtype, self.limit = dtype, limit
        self._clear()

    def _clear(self) -> None:
        self.keys = np.zeros(0, dtype=np.uint64)
        self.at = np.zeros(0, dtype=np.int64)
        self.n = np.zeros(0, dtype=np.int32)
        self.size = 0
        self.flat = np.zeros(0, dtype=self.dtype)

    def _learn(self, keys: np.ndarray, pieces: list[str]) -> None:
        ids: list[list[int]] = []
        for i in range(0, len(pieces), 5000):
            ids += [e.ids for e in self.tokenizer.encode_batch_fast(pieces[i : i + 5000], add_special_tokens=False)]
        n = np.array([len(x) for x in ids], dtype=np.int32)
        flat = np.array([y for x in ids for y in x], dtype=self.dtype)
        at = self.size + np.cumsum(n) - n
        where = np.searchsorted(self.keys, keys)
        self.keys, self.at, self.n = np.insert(self.keys, where, keys), np.insert(self.at, where, at), np.insert(self.n, where, n)
        self.flat = np.concatenate((self.flat, flat))
        self.size += len(flat)

    def _with_added(self, data: np.ndarray, bounds: np.ndarray) -> set[int]:
        """Texts of a slice that hold the string of an added token."""
        raw, found = data.tobytes(), set()
        for mark in self.added:
            at = raw.find(mark)
            while at >= 0:
                i = int(np.searchsorted(bounds, at, "right")) - 1
                if at + len(mark) <= bounds[i + 1]:
                    found.add(i)
                at = raw.find(mark, at + 1)
        return found

    def __call__(self, s: Slice, end_id: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """The ids of a slice's texts one after the other (each closed by ``end_id``), and how many each has."""
        data, bounds = s.data, s.bounds
        extra = 0 if end_id is None else 1
        ends, starts = _spaces(data)
        cut = np.zeros(len(data), dtype=bool)
        cut[1:-1] = (data[1:-1] == 32) & ~ends[:-2] & ~starts[2:]
        head = bounds[:-1][np.diff(bounds) > 0]
        edge = np.zeros(len(data) + 1, dtype=bool)
        edge[bounds] = True
        cut &= ~(edge[:-1] | edge[1:])  # a space at either end of a text stays with its neighbour
        cut[1:] |= _ALNUM[data[:-1]] & _MARK[data[1:]]
        line = np.zeros(len(data) + 1, dtype=bool)
        line[1:-2] = (data[1:-1] == 10) & ~ends[:-2] & ~starts[2:]
        line[:-1] &= ~(edge[:-1] | edge[1:])
        cut |= line[:-1]
        cut[1:] |= line[:-2]
        for i in self._with_added(data, bounds):
            cut[bounds[i] : bounds[i + 1]] = False
        cut[head] = True
        a = np.flatnonzero(cut)
        b = np.append(a[1:], len(data)) if len(a) else a
        keys = span_hashes(data, a, b)
        place = np.minimum(np.searchsorted(self.keys, keys), max(len(self.keys) - 1, 0))
        new = np.flatnonzero(self.keys[place] != keys) if len(self.keys) else np.arange(len(keys))
        if len(new):
            fresh, first = np.unique(keys[new], return_index=True)
            at = new[first]
            if len(self.keys) + len(fresh) > self.limit:
                self._clear()
                fresh, at = np.unique(keys, return_index=True)
            self._learn(fresh, [data[i:j].tobytes().decode() for i, j in zip(a[at], b[at], strict=True)])
            place = np.searchsorted(self.keys, keys)
        n = self.n[place].astype(np.int64) if len(keys) else np.zeros(0, dtype=np.int64)
        before = np.concatenate(([0], np.cumsum(n)))
        lengths = np.diff(before[np.searchsorted(a, bounds)])
        source = np.repeat(self.at[place] - before[:-1], n) + np.arange(before[-1]) if len(keys) else np.zeros(0, dtype=np.int64)
        out = np.full(int(before[-1]) + extra * s.n, end_id or 0, dtype=self.dtype)
        out[np.arange(before[-1]) + extra * np.repeat(np.arange(s.n), lengths)] = self.flat[source]
        return out, lengths + extra


def _encoder(path: str, dtype: np.dtype) -> PieceEncoder:
    """One encoder for all tasks of a worker process, so that what it has learnt serves the next task."""
    home = sys.modules.setdefault("_refweft_encoders", types.ModuleType("_refweft_encoders"))
    key = (path, dtype.str)
    found = home.__dict__.get(key)
    if found is None:
        home.__dict__.clear()
        found = home.__dict__[key] = PieceEncoder(path, dtype)
    return found


def _id_type(width: int) -> np.dtype:
    return np.dtype("<u2" if width == 2 else "<u4")


def _write(tokenizer: str, folder: str, width: int, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard = TaskContext.get().partitionId()
        encode = _encoder(tokenizer, _id_type(width))
        ids, nulls, lengths = [], [], []
        with tempfile.TemporaryFile() as spool:  # freed with the task, even if it is lost
            for batch in batches:
                for s in slices(batch.column(1)):
                    flat, n = encode(s, end_id)
                    spool.write(flat.tobytes())
                    lengths.append(n)
                nulls.append(batch.column(0).is_null().to_numpy(zero_copy_only=False).astype(np.uint8))
                ids.append(batch.column(0).fill_null(0).to_numpy(zero_copy_only=False))
            if not ids:
                return
            n_docs, offsets = sum(map(len, ids)), np.concatenate(([0], np.cumsum(np.concatenate(lengths))))
            head = np.array([MAGIC, width, n_docs, offsets[-1], 0], dtype="<i8").tobytes()
            flags = np.concatenate(nulls).tobytes()
            index = head + np.concatenate(ids).astype("<i8").tobytes() + flags + b"\0" * (-len(flags) % 8) + offsets.astype("<i8").tobytes()
            spool.seek(0)
            publish(f"{folder}/shard-{shard:06d}.bin", lambda out: shutil.copyfileobj(spool, out, 1 << 20))
            publish(f"{folder}/shard-{shard:06d}.idx", lambda out: out.write(index))
        yield pa.RecordBatch.from_arrays([pa.array([shard], pa.int64()), pa.array([n_docs], pa.int64()), pa.array([int(offsets[-1])], pa.int64())], names=["shard", "n_docs", "n_ids"])

    return run


def id_width(tokenizer: str) -> int:
    """Bytes an id needs: two if every id of the tokenizer, added tokens included, fits, else four."""
    from tokenizers import Tokenizer

    return 2 if max(Tokenizer.from_file(tokenizer).get_vocab(with_added_tokens=True).values()) < 1 << 16 else 4


def write_token_files(docs: DataFrame, tokenizer: str, end_id: int = 0, folder: str | None = None) -> tuple[str, DataFrame]:
    """Encode ``docs`` (doc_id, text) into shards; returns the folder and its manifest.

    Ids are those of the library on the whole text with its default settings.

    The manifest has one row per shard: shard, n_docs, n_ids, base.  Documents
    ascend in doc_id, null first; ties of a repeated doc_id ascend by text.  Null
    text counts as empty and is one end id; an empty table makes no shard.
    """
    folder = folder or new_dir(docs.sparkSession, "tokens")
    width = id_width(tokenizer)
    rows = docs.select("doc_id", "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    shards = materialise(rows.mapInArrow(_write(tokenizer, folder, width, end_id), "shard long, n_docs long, n_ids long"), "manifest")
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)  # one row a shard
    return folder, shards.withColumn("base", F.coalesce(F.sum("n_ids").over(before), F.lit(0)))


def _mapped(path: str) -> memoryview | mmap.mmap:
    local = local_path(path)
    if local is None:
        return memoryview(open_shared(path).read())
    with open(local, "rb") as f:
        return mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ) if os.path.getsize(local) else memoryview(b"")


class TokenShard:
    """A shard opened for reading: ``ids_of(i)`` is a view into the mapped file."""

    def __init__(self, folder: str, shard: int):
        raw = _mapped(f"{folder}/shard-{shard:06d}.idx")
        magic, width, self.n_docs, self.n_ids, _ = np.frombuffer(raw, "<i8", 5).tolist()
        if magic != MAGIC:
            raise ValueError(f"shard {shard}: not a token index")
        self.doc_ids = np.frombuffer(raw, "<i8", self.n_docs, 40)
        at = 40 + 8 * self.n_docs
        self.nulls = np.frombuffer(raw, np.uint8, self.n_docs, at).astype(bool)
        self.offsets = np.frombuffer(raw, "<i8", self.n_docs + 1, at + self.n_docs + -self.n_docs % 8)
        self.ids = np.frombuffer(_mapped(f"{folder}/shard-{shard:06d}.bin"), _id_type(width))
        if len(self.ids) != self.n_ids or self.offsets[-1] != self.n_ids:
            raise ValueError(f"shard {shard}: {len(self.ids)} ids, {self.n_ids} expected")

    def ids_of(self, i: int) -> np.ndarray:
        return self.ids[self.offsets[i] : self.offsets[i + 1]]


def read_token_files(folder: str, manifest: DataFrame) -> DataFrame:
    """One row per document in the files: doc_id, start, n_tokens, ids_crc32.

    Null and repeated doc_ids come back as written, each with a row of its own;
    an empty manifest gives no rows.  Raises ValueError if a shard's files do not
    fit each other.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                s = TokenShard(folder, shard)
                for a in range(0, s.n_docs, 10_000):
                    b = min(a + 10_000, s.n_docs)
                    crc = [zlib.crc32(s.ids_of(i).astype("<u4").tobytes()) for i in range(a, b)]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(s.doc_ids[a:b], mask=s.nulls[a:b]), pa.array(base + s.offsets[a:b]), pa.array(np.diff(s.offsets[a : b + 1])), pa.array(crc, pa.int64())],
                        names=["doc_id", "start", "n_tokens", "ids_crc32"],
                    )

    n = max(1, manifest.count())
    return manifest.select("shard", "base").repartitionByRange(n, "shard").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
