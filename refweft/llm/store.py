"""Shared-folder helpers: every intermediate lives where all executors can read it."""

from __future__ import annotations

import os
import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refweft.session import materialise, materialise_counting, new_dir, release, remove, shared_root

__all__ = ["materialise", "materialise_counting", "new_dir", "release", "remove", "shared_root", "open_shared", "local_path", "publish", "keep_frequent", "row_key"]


def row_key(docs: DataFrame) -> list[Column]:
    """Columns ``id0`` and ``text_hash`` that tell the rows of documents apart.

    Rows with equal values have equal texts (64 bits of hash), whatever their
    doc_id: null counts as 0, and a repeated id keeps its texts apart.
    """
    return [F.coalesce("doc_id", F.lit(0).cast("long")).alias("id0"), F.xxhash64("text").alias("text_hash")]


def keep_frequent(rows: DataFrame, often: DataFrame, keys: list[str], total: int, share: int = 1000) -> DataFrame:
    """The rows whose one or two ``keys`` stand in ``often`` (keys, n), one row there a key.

    Rows of keys with more than one in ``share`` of the ``total`` rows are known by
    a list of those keys, fewer than ``share``, wherever they are; only rows of
    other keys move to meet ``often``, so no task holds all rows of a hot key.
    """
    hot = often.where(F.col("n") * share > total).select(*keys).collect()
    rest = often.where(F.col("n") * share <= total).select(*keys).hint("merge")
    if not hot:
        return rows.join(rest, keys, "left_semi")
    listed = F.col(keys[0]).isin([r[0] for r in hot])
    if len(keys) == 2:
        pairs: dict = {}
        for a, b in hot:
            pairs.setdefault(a, []).append(b)
        known = F.lit(False)
        for n in {len(v) for v in pairs.values()}:
            some = {a: v for a, v in pairs.items() if len(v) == n}
            seconds = F.create_map(*[x for a, v in some.items() for x in (F.lit(a), F.array(*map(F.lit, v)))])
            known = known | (F.col(keys[0]).isin(list(some)) & F.coalesce(F.array_contains(seconds[F.col(keys[0])], F.col(keys[1])), F.lit(False)))
        listed = known
    return rows.where(listed).unionByName(rows.where(~listed).join(rest, keys, "left_semi"))


def open_shared(path: str, mode: str = "rb"):
    """Open a file of the shared folder from any process.

    ``file:`` paths are mounted everywhere by definition of the folder; other
    schemes go through the Arrow file system of that scheme.
    """
    if path.startswith("file:") or path.startswith("/"):
        local = local_path(path)
        if "w" in mode:
            os.makedirs(os.path.dirname(local), exist_ok=True)
        return open(local, mode)
    from pyarrow import fs

    system, inner = fs.FileSystem.from_uri(path)
    if "w" in mode:
        system.create_dir(inner.rsplit("/", 1)[0], recursive=True)
        return system.open_output_stream(inner)
    return system.open_input_file(inner)


def local_path(path: str) -> str | None:
    """The mounted path of a ``file:`` URI or plain path, else None."""
    if path.startswith("file:"):
        return "/" + path[5:].lstrip("/")
    return path if path.startswith("/") else None


def publish(path: str, write) -> None:
    """Run ``write(handle)`` on a private name, then move it to ``path``.

    A retried or speculative task therefore replaces a file by an equal one and
    readers never see half of it.
    """
    private = f"{path}.{uuid.uuid4().hex}"
    with open_shared(private, "wb") as out:
        write(out)
    local = local_path(path)
    if local:
        os.replace(local_path(private), local)
        return
    from pyarrow import fs

    system, inner = fs.FileSystem.from_uri(path)
    system.move(fs.FileSystem.from_uri(private)[1], inner)
