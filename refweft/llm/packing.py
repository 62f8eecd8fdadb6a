"""Packing into optimal length buckets.

A dynamic programme over the global length histogram chooses the bucket bounds
that minimise padding; inside a bucket, documents form batches of at most
``budget`` tokens counting padding.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from refweft.llm.store import materialise

EXACT_BITS = 12  # lengths up to 2**12 keep their own histogram bin


def length_bin(length: Column) -> Column:
    """Upper end of the length's histogram bin: exact to 4096, then 4096 bins an octave.

    The histogram thus has a bounded number of bins (some 4096 an octave of
    length) whatever the input.
    """
    step = F.expr(f"shiftleft(1L, greatest(0, cast(ceil(log2(greatest({{0}}, 1))) as int) - {EXACT_BITS}))".format("length"))
    return (F.ceil(length / step) * step).cast("long")


def optimal_bounds(lengths: np.ndarray, counts: np.ndarray, k: int) -> list[int]:
    """Bounds of at most k buckets with the least total padding.

    ``lengths`` ascend.  cost(i, j) = padding if lengths i..j share a bucket;
    it satisfies the quadrangle inequality, so the best split of a longer prefix
    never lies left of that of a shorter one, and each of the k layers is
    solved by halving: O(k n log n) instead of O(k n**2).
    """
    n = len(lengths)
    if n <= k:
        return [int(x) for x in lengths]
    rows = np.concatenate(([0], np.cumsum(counts, dtype=np.float64)))
    mass = np.concatenate(([0], np.cumsum(counts * lengths, dtype=np.float64)))

    def cost(i, j):  # items i..j-1 in one bucket; i may be an array
        return lengths[j - 1] * (rows[j] - rows[i]) - (mass[j] - mass[i])

    best = np.array([0.0] + [cost(0, j) for j in range(1, n + 1)])
    splits = []
    for _ in range(1, k):
        new, cut = np.full(n + 1, np.inf), np.zeros(n + 1, dtype=np.int64)
        new[0] = 0
        todo = [(1, n, 0, n - 1)]
        while todo:
            lo, hi, left, right = todo.pop()
            if lo > hi:
                continue
            mid = (lo + hi) // 2
            i = np.arange(left, min(right, mid - 1) + 1)
            total = best[i] + cost(i, mid)
            at = int(np.argmin(total))
            new[mid], cut[mid] = total[at], i[at]
            todo += [(lo, mid - 1, left, int(i[at])), (mid + 1, hi, int(i[at]), right)]
        best, splits = new, [*splits, cut]
    bounds, j = [], n
    for cut in reversed(splits):
        bounds.append(int(lengths[j - 1]))
        j = int(cut[j])
        if j == 0:
            break
    if j:
        bounds.append(int(lengths[j - 1]))
    return sorted(set(bounds))


def pack(docs: DataFrame, length: Column, n_buckets: int = 8, budget: int = 65_536, shard_rows: int = 20_000, keep: tuple[str, ...] = ()) -> DataFrame:
    """One row per row of ``docs``: doc_id, length, bucket_len, batch_id, batch_docs, padding.

    ``length`` is an expression over ``docs``; null counts as 0, and rows of
    length 0 go to the smallest bucket.  A batch holds max(1, budget // bucket_len)
    rows, the last one of a bucket fewer; batch ids are unique over all buckets.
    Order inside a bucket is by a hash of the whole row, then doc_id, so it is
    repeatable and rows of one repeated or null id are spread like all others;
    an empty table gives no rows.  Places in a bucket come from prefix sums over shards of it,
    so no bucket meets in one task.
    """
    spark = docs.sparkSession
    rows = docs.select("doc_id", F.coalesce(length, F.lit(0)).cast("long").alias("length"), F.xxhash64(*[F.col(f"`{c}`") for c, t in docs.dtypes if "map<" not in t and "variant" not in t]).alias("order"), *keep)
    rows = materialise(rows.withColumn("bin", length_bin(F.col("length"))), "lengths")
    hist = sorted((r.bin, r.n) for r in rows.groupBy("bin").agg(F.count("*").alias("n")).collect())  # bounded, see length_bin
    bounds = optimal_bounds(np.array([b for b, _ in hist], dtype=np.int64), np.array([n for _, n in hist], dtype=np.int64), n_buckets) if hist else [0]
    per = {b: max(1, budget // b) if b else budget for b in bounds}
    size = dict.fromkeys(bounds, 0)
    for b, n in hist:
        size[next(x for x in bounds if x >= b)] += n
    first, facts = 0, []
    for b in bounds:
        facts.append((b, per[b], first, max(1, -(-size[b] // shard_rows))))
        first += -(-size[b] // per[b])
    facts = spark.createDataFrame(facts, "bucket_len long, per long, first_batch long, shards long")  # n_buckets rows
    bucket = F.element_at(F.filter(F.array(*map(F.lit, bounds)), lambda x: x >= F.col("bin")), 1).cast("long")
    rows = rows.withColumn("bucket_len", bucket).join(F.broadcast(facts), "bucket_len")
    # shards cut the range of the hash evenly, so shard order is hash order
    rows = rows.withColumn("shard", F.least(F.floor((F.col("order") / float(1 << 64) + 0.5) * F.col("shards")), F.col("shards") - 1))
    shards = rows.groupBy("bucket_len", "shard").agg(F.count("*").alias("n"))
    below = Window.partitionBy("bucket_len").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    base = shards.select("bucket_len", "shard", F.coalesce(F.sum("n").over(below), F.lit(0)).alias("base"))
    place = F.row_number().over(Window.partitionBy("bucket_len", "shard").orderBy("order", "doc_id", "length")) - 1
    placed = rows.withColumn("place", place).join(base, ["bucket_len", "shard"]).withColumn("place", F.col("place") + F.col("base"))
    total = F.element_at(F.create_map(*[F.lit(x) for b in bounds for x in (b, size[b])]), F.col("bucket_len"))
    local = F.floor(F.col("place") / F.col("per"))
    return placed.select(
        "doc_id", "length", "bucket_len", (F.col("first_batch") + local).cast("long").alias("batch_id"),
        F.least(F.col("per"), total - local * F.col("per")).cast("long").alias("batch_docs"), (F.col("bucket_len") - F.col("length")).alias("padding"), *keep,
    )
