"""Surrounding operators over references, the given tables and messages, in plain DataFrame form."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from refweft.functions import comparators as C


def best_neighbours(scored: DataFrame, k: int = 3, at: tuple[str, ...] = ()) -> DataFrame:
    """The k best-scored partners of each reference; the window limit is pushed below its shuffle, and pairs that lie by ``at``, a column that a reference fixes, are not shuffled."""
    sides = F.array(*[F.struct(F.col(r).alias("ref_id"), F.col(o).alias("other")) for r, o in (("lo", "hi"), ("hi", "lo"))])
    both = scored.select("cls", *at, F.inline(sides), "rv")
    place = F.row_number().over(Window.partitionBy(*at, "cls", "ref_id").orderBy(F.desc("rv"), "other"))
    return both.withColumn("place", place).where(F.col("place") <= k).drop(*at)


def popularity(gold: DataFrame) -> DataFrame:
    """Entities ranked by references in each class and data set."""
    n = gold.groupBy("cls", "ds", "ent").agg(F.count("*").alias("refs"))
    w = Window.partitionBy("cls", "ds").orderBy(F.desc("refs"))
    return n.withColumn("rank", F.rank().over(w)).withColumn("dense", F.dense_rank().over(w))


def range_pairs(table: DataFrame, key: str, value: str, width: int) -> DataFrame:
    """Pairs of rows of one key whose values lie within ``width``: each row meets its own bin and the next."""
    rows = table.select(F.col(key).alias("k"), "ref_id", F.col(value).alias("v")).where("v is not null").withColumn("bin", F.floor(F.col("v") / width))
    far = rows.select("k", F.col("ref_id").alias("r2"), F.col("v").alias("v2"), F.explode(F.array(F.col("bin") - 1, F.col("bin"))).alias("bin"))
    near = F.abs(F.col("v") - F.col("v2")) <= width
    once = (F.col("v") < F.col("v2")) | ((F.col("v") == F.col("v2")) & (F.col("ref_id") < F.col("r2")))
    hit = rows.join(far, ["k", "bin"]).where(near & once)
    return hit.select("k", F.least("ref_id", "r2").alias("lo"), F.greatest("ref_id", "r2").alias("hi")).distinct()


def key_duplicates(lines: DataFrame) -> DataFrame:
    """Rows of one key pair, with how often it occurs."""
    return lines.groupBy("l_orderkey", "l_linenumber").agg(F.count("*").alias("n"))


#: Products a class of equal names has in one row at most; a row of the join is a pair of such slices.
SLICE = 256


def product_slices(parts: DataFrame) -> DataFrame:
    """(slice_id, p_brand, p_type, w, often, keys): products of one brand, type and set of name words, in slices; those whose key occurs more often lie apart."""
    p = parts.select("p_partkey", "p_brand", "p_type", F.array_sort(F.array_distinct(F.split(F.lower("p_name"), " "))).alias("w"))
    p = p.where("p_partkey is not null and p_brand is not null and p_type is not null and w is not null")
    p = p.withColumn("often", F.count("*").over(Window.partitionBy("p_partkey")) > 1)
    same = ["p_brand", "p_type", "w", "often"]
    n = p.groupBy(*same).agg(F.ceil(F.count("*") / SLICE).cast("int").alias("slices"))
    dealt = p.join(n, same).withColumn("slice", F.pmod(F.xxhash64("p_partkey"), "slices"))
    return dealt.groupBy(*same, "slice").agg(F.collect_list("p_partkey").alias("keys")).drop("slice").withColumn("slice_id", F.monotonically_increasing_id())


def near_slices(slices: DataFrame) -> DataFrame:
    """(a, b, own, often, sim, keys_a, keys_b): pairs of slices of one brand and type with names that share a word, a slice and itself included (own).

    Names are compared once for two slices.  The rows are dealt by their
    number of pairs, not their bytes, since each gives up to ``SLICE`` squared.
    """
    tasks = int(slices.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    a, b = (slices.select("p_brand", "p_type", F.col("slice_id").alias(x), F.col("w").alias(f"w{x}"), F.col("often").alias(f"o{x}"), F.col("keys").alias(f"keys_{x}")) for x in "ab")
    met = a.join(b, ["p_brand", "p_type"]).where("a <= b").withColumn("sim", C.jaccard(F.col("wa"), F.col("wb"))).where("sim > 0")
    return met.select("a", "b", F.expr("a = b").alias("own"), F.expr("oa or ob").alias("often"), "sim", "keys_a", "keys_b").repartition(tasks, "a", "b")


def _paired(near: DataFrame, *more: str) -> DataFrame:
    """(x, y, lo, hi, *more): all pairs of products of two slices; x is of slice a."""
    rows = near.select("own", *more, F.explode("keys_a").alias("x"), "keys_b").select("own", *more, "x", F.explode("keys_b").alias("y"))
    return rows.where("x < y or (not own and x > y)").select("x", "y", F.least("x", "y").alias("lo"), F.greatest("x", "y").alias("hi"), *more)


def name_token_pairs(parts: DataFrame, store) -> DataFrame:
    """Products of one brand and type with names that share a word; products of equal names are compared as one."""
    return _paired(near_slices(store(product_slices(parts), "products")), "sim").select("lo", "hi", "sim")


def product_shared_suppliers(parts: DataFrame, lines: DataFrame, store) -> DataFrame:
    """``name_token_pairs`` with the number of suppliers that both products have, zero included.

    Pairs with a supplier are found from the suppliers and come to the slices as
    a map for each product, so the pairs themselves are never shuffled; only those
    of products whose key occurs more often are added up.
    """
    slices = store(product_slices(parts), "products")
    near = near_slices(slices)
    own = slices.select("p_brand", "p_type", "w", "slice_id", F.explode(F.array_distinct("keys")).alias("part"))
    s = lines.select(F.col("l_partkey").alias("part"), F.col("l_suppkey").alias("supplier")).where("part is not null and supplier is not null")
    s = s.repartition(int(slices.sparkSession.conf.get("spark.sql.shuffle.partitions")), "part").distinct().join(own, "part")
    one, two = (s.select("p_brand", "p_type", "supplier", F.col("w").alias(f"w{a}"), F.col("slice_id").alias(a), F.col("part").alias(x)) for a, x in (("a", "x"), ("b", "y")))
    hit = one.join(two, ["supplier", "p_brand", "p_type"]).where("(a < b and x != y) or (a = b and x < y)").where(F.arrays_overlap("wa", "wb"))
    hit = hit.select("a", "b", "x", "y").repartition(int(slices.sparkSession.conf.get("spark.sql.shuffle.partitions")), "a", "b").groupBy("a", "b", "x", "y").agg(F.count("*").alias("shared"))
    hit = hit.groupBy("a", "b", "x").agg(F.map_from_entries(F.collect_list(F.struct("y", "shared"))).alias("of_x")).groupBy("a", "b").agg(F.map_from_entries(F.collect_list(F.struct("x", "of_x"))).alias("known"))
    rows = near.join(hit, ["a", "b"], "left").select("own", "often", "sim", "known", F.explode("keys_a").alias("x"), "keys_b")
    rows = rows.select("own", "often", "sim", "x", "keys_b", F.col("known")[F.col("x")].alias("of_x")).select("own", "often", "sim", "x", "of_x", F.explode("keys_b").alias("y")).where("x < y or (not own and x > y)")
    rows = rows.select(F.least("x", "y").alias("lo"), F.greatest("x", "y").alias("hi"), "sim", F.coalesce(F.col("of_x")[F.col("y")], F.lit(0).cast("long")).alias("shared"), "often")
    told = rows.where("often").groupBy("lo", "hi", "sim").agg(F.sum("shared").alias("shared"))
    return rows.where("not often").select("lo", "hi", "sim", "shared").unionByName(told)


def exact_copies(docs: DataFrame) -> DataFrame:
    return docs.groupBy(F.md5("text").alias("digest")).agg(F.count("*").alias("copies"), F.min("doc_id").alias("first_id"))


def quoted_passages(docs: DataFrame, passages: DataFrame, k: int = 8) -> DataFrame:
    """Documents that quote a passage whole, word for word between blanks: they meet on its first words, then the text decides.

    Passages shorter than ``k`` words meet on all their words.
    """
    w = F.split(F.lower("text"), " ")
    p = passages.select("item_id", F.lower("text").alias("passage"), w.alias("w")).withColumn("n", F.least(F.size("w"), F.lit(k)))
    p = p.select("item_id", "passage", "n", F.xxhash64(F.array_join(F.expr("slice(w, 1, n)"), " ")).alias("g"))
    lengths = sorted(r.n for r in p.select("n").distinct().collect())  # k values at most
    rows = docs.select("doc_id", F.lower("text").alias("text"), F.explode(F.array(*map(F.lit, lengths)) if lengths else F.array().cast("array<int>")).alias("n"))
    grams = F.expr("transform(sequence(1, greatest(size(w) - n + 1, 1)), i -> xxhash64(array_join(slice(w, i, n), ' ')))")
    rows = rows.withColumn("w", F.split("text", " ")).withColumn("g", F.explode(F.array_distinct(grams)))
    hit = rows.select("doc_id", "text", "n", "g").join(p, ["n", "g"]).where(F.contains(F.concat(F.lit(" "), "text", F.lit(" ")), F.concat(F.lit(" "), "passage", F.lit(" "))))
    return hit.select("doc_id", "item_id").distinct()


def host(url: Column) -> Column:
    return F.regexp_extract(url, "://([^/]+)", 1)


def page_title(html: Column) -> Column:
    return F.regexp_extract(html, "<title>([^<]*)</title>", 1)


def vector_pairs(vectors: DataFrame, threshold: float, blocks: int = 16) -> DataFrame:
    """All pairs at or above a cosine: an exact block join over a stated number of blocks.

    Every pair of blocks is one group, so memory is two blocks; the work is the
    quadratic one that an exact answer needs.
    """
    v = vectors.select("vec_id", "embedding", F.pmod("vec_id", F.lit(blocks)).alias("b"))
    left = v.select(F.col("vec_id").alias("lo"), F.col("embedding").alias("x"), F.col("b").alias("i"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("j"))
    right = v.select(F.col("vec_id").alias("hi"), F.col("embedding").alias("y"), F.col("b").alias("j"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("i"))
    return left.join(right, ["i", "j"]).where("lo < hi").withColumn("cosine", C.cmp_cosine(F.col("x"), F.col("y"))).where(F.col("cosine") >= threshold).select("lo", "hi", F.round("cosine", 6).alias("cosine"))


def conversation_contacts(turns: DataFrame) -> DataFrame:
    """Role pairs that take part in one conversation, with the number of conversations."""
    r = turns.select("conv_id", "role").distinct()
    return r.alias("a").join(r.alias("b"), "conv_id").where("a.role < b.role").groupBy(F.col("a.role").alias("role_a"), F.col("b.role").alias("role_b")).agg(F.count("*").alias("conversations"))


def running_contacts(mail: DataFrame) -> DataFrame:
    """Messages of each person so far, in order of the message."""
    w = Window.partitionBy("ds", "ent").orderBy("event_id", "side").rowsBetween(Window.unboundedPreceding, 0)
    return mail.select("ds", "ent", "event_id", "side", F.count("*").over(w).alias("so_far"))


def previous_message(events: DataFrame) -> DataFrame:
    """Seconds since the same user's message before."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    seconds = F.unix_timestamp(F.col("ts").cast("timestamp"))
    before = F.lag(F.col("event_id")).over(w)
    return events.select("event_id", "user_id", before.alias("previous_id"), (seconds - F.lag(seconds).over(w)).alias("gap_seconds"))


def asof_last_order(events: DataFrame, orders: DataFrame) -> DataFrame:
    """For each event the latest order of its user at that time: one sort of the union, no range join."""
    e = events.select(F.col("user_id").alias("who"), F.col("ts"), "event_id", F.lit(None).cast("long").alias("order_id"), F.lit(1).alias("side"))
    o = orders.select(F.col("o_custkey").alias("who"), F.col("o_orderdate").alias("ts"), F.lit(None).cast("long").alias("event_id"), F.col("o_orderkey").alias("order_id"), F.lit(0).alias("side"))
    w = Window.partitionBy("who").orderBy("ts", "side", "order_id").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("last_order", F.last("order_id", ignorenulls=True).over(w)).where("side = 1").select("event_id", F.col("who").alias("user_id"), "last_order")


def mail_hourly(events: DataFrame) -> DataFrame:
    t = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return t.groupBy(F.window("ts", "1 hour").alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.unix_timestamp("w.start").alias("hour_start"), "user_id", "n")


def mail_sliding(events: DataFrame) -> DataFrame:
    t = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return t.groupBy(F.window("ts", "6 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.unix_timestamp("w.start").alias("start"), "n")


def mail_sessions(events: DataFrame, gap_minutes: int = 30) -> DataFrame:
    t = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return t.groupBy(F.session_window("ts", f"{gap_minutes} minutes").alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_timestamp("w.start").alias("session_start"), "n")


def interval_pairs(events: DataFrame, first: str, then: str, seconds: int = 3600) -> DataFrame:
    """Events of one user of type ``first`` followed by ``then`` within an interval: hour bins, then the exact bound."""
    e = events.select("event_id", "user_id", "event_type", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("t")).withColumn("bin", F.floor(F.col("t") / seconds))
    a = e.where(F.col("event_type") == first).select("user_id", F.col("event_id").alias("first_id"), F.col("t").alias("ta"), F.explode(F.array("bin", F.col("bin") + 1)).alias("bin"))
    b = e.where(F.col("event_type") == then).select("user_id", F.col("event_id").alias("then_id"), F.col("t").alias("tb"), "bin")
    return a.join(b, ["user_id", "bin"]).where((F.col("tb") >= F.col("ta")) & (F.col("tb") <= F.col("ta") + seconds)).select("user_id", "first_id", "then_id")


def richest_customers(nations: DataFrame, customers: DataFrame, k: int = 3) -> DataFrame:
    """The k customers of each nation with the largest balance, by a lateral join."""
    own = customers.where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(k)
    return nations.lateralJoin(own).select("n_nationkey", "c_custkey", "c_acctbal")


def contact_set_sizes(contacts: DataFrame, persons: DataFrame) -> DataFrame:
    """Distinct contacts per data set: exact, and whether a HyperLogLog sketch, merged from parts, is within five per cent."""
    rows = contacts.join(persons.select(F.col("ref_id").alias("person"), "ds"), "person")
    exact = rows.groupBy("ds").agg(F.countDistinct("contact").alias("contacts"))
    parts = rows.groupBy("ds", F.pmod("person", F.lit(4)).alias("part")).agg(F.hll_sketch_agg("contact").alias("sketch"))
    told = parts.groupBy("ds").agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("told"))
    return exact.join(told, "ds").select("ds", "contacts", (F.abs(F.col("told") - F.col("contacts")) * 20 <= F.col("contacts")).alias("close"))


def props_by_type(events: DataFrame) -> DataFrame:
    """Events by type, with the sum of the number in their JSON properties."""
    k = F.from_json("props", "k long")["k"]
    return events.groupBy("event_type").agg(F.count("*").alias("n"), F.sum(k).alias("k_sum"), F.count(k).alias("with_k"))


def recent_messages(events: DataFrame, seconds: int = 86_400) -> DataFrame:
    """Messages of the same user in the time before each, by a range frame, and the quarter of the user's messages it is in."""
    t = F.unix_timestamp(F.col("ts").cast("timestamp"))
    own = Window.partitionBy("user_id").orderBy("t")
    rows = events.select("event_id", "user_id", t.alias("t"))
    rows = rows.withColumn("recent", F.count("*").over(own.rangeBetween(-seconds, 0)))
    return rows.withColumn("quarter", F.ntile(4).over(Window.partitionBy("user_id").orderBy("t", "event_id"))).select("event_id", "user_id", "recent", "quarter")
