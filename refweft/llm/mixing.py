"""Mixing sources to target weights, by native functions only.

Each source gets a target by its weight, capped at ``max_epochs`` times its
size, the excess shared again by weight (water filling, solved by one ordered
pass over the sources).  A source first gives whole epochs; the rest of its
target is a weighted sample without replacement: keys -ln(u) / weight
(Efraimidis and Spirakis), ascending, cut where the running size meets the rest.

The running size needs no sort of a whole source.  Keys fall into ordered bins
whose sizes are measured; by their prefix sums the bins below the cut are taken
and those above are not, and the bin at the cut is divided into bins again, until
it is small enough to be sorted.  Each pass reads keys and sizes alone and narrows
the cut some hundredfold, however the keys are spread.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from refweft.llm.store import materialise, materialise_counting, release, row_key

WORD = r"[^\x20\x09-\x0D]+"


def n_words(text: Column) -> Column:
    """Words of a text, 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def text_weight(text: Column) -> Column:
    """A quality weight in [0.05, 1]: falls with the share of markup symbols."""
    length = F.greatest(F.length(text), F.lit(1))
    symbols = F.length(text) - F.length(F.translate(text, "#*$%&|<>", ""))
    return F.coalesce(F.greatest(F.lit(0.05), 1 - 10 * symbols / length), F.lit(0.05))


def source_targets(sources: DataFrame, weights: tuple[int, ...] = (5, 2, 1), max_epochs: int = 3) -> DataFrame:
    """``source, source_size, target`` for rows (source, source_size).

    Sources in code-point order, null last, take the weights in turn.  With the
    sources ordered by cap / weight, the level is found at the first source
    whose cap the level of all later ones does not exceed.
    """
    place = (F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1) % len(weights)
    s = sources.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (place + 1).cast("int"))).withColumn("cap", F.col("source_size") * max_epochs)
    before = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    s = s.withColumn("left_size", F.sum("source_size").over(whole) - F.coalesce(F.sum("cap").over(before), F.lit(0)))
    s = s.withColumn("left_weight", F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
    s = s.withColumn("level", F.when(F.col("left_size") * F.col("weight") <= F.col("cap") * F.col("left_weight"), F.struct(F.col("left_weight").alias("k"), F.col("left_size").alias("v"))))
    s = s.withColumn("level", F.max("level").over(whole))  # the first such source has the most weight left
    target = F.least(F.col("cap").cast("double"), F.col("weight") * F.col("level.v") / F.col("level.k"))
    return s.select("source", "source_size", F.coalesce(target, F.col("cap").cast("double")).alias("target"))


def _narrowed(drawn: DataFrame, spans: DataFrame, bins: int) -> DataFrame:
    """Each source's span of keys around its cut, one pass narrower.

    ``spans``: source, rest, lo, hi, base (size of the keys below lo), rows.  The
    new span is the first bin at whose end the running size meets the rest.
    """
    inside = drawn.alias("d").join(spans.where("rest > 0").alias("p"), F.col("d.source").eqNullSafe(F.col("p.source")) & (F.col("draw") >= F.col("lo")) & (F.col("draw") <= F.col("hi")))
    width = F.when(F.col("hi") > F.col("lo"), F.col("hi") - F.col("lo"))
    place = F.coalesce(F.least(F.floor((F.col("draw") - F.col("lo")) / width * bins), F.lit(bins - 1)), F.lit(0))
    sums = inside.select("d.source", "rest", "base", "draw", "size", place.alias("bin")).groupBy("source", "rest", "base", "bin").agg(F.sum("size").alias("bin_size"), F.count("*").alias("rows"), F.min("draw").alias("lo"), F.max("draw").alias("hi"))
    below = Window.partitionBy("source").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("base", F.col("base") + F.coalesce(F.sum("bin_size").over(below), F.lit(0)))
    at = sums.where(F.col("base") + F.col("bin_size") >= F.col("rest"))
    return at.groupBy("source", "rest").agg(F.min(F.struct("bin", "lo", "hi", "base", "rows")).alias("b")).select("source", "rest", "b.lo", "b.hi", "b.base", "b.rows")


def mix(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), max_epochs: int = 3, sort_rows: int = 4_000, bins: int = 512, seed: int = 7) -> DataFrame:
    """One row per row of ``docs``: doc_id, size, source_size, target, taken, n_times.

    ``taken`` is size times the number of times the mix repeats the document
    (whole documents only; the one at the cut is in if at least half of it fits).
    Draws depend on doc_id, text and ``seed`` alone, so reruns agree; ties of
    equal keys fall by doc_id, then size.  Null text has size 0, null source is a
    source, null and repeated ids are ordinary rows, an empty table gives none;
    other columns are not read.  At most ``sort_rows`` rows of a source are
    sorted, or those of one key if more rows are equal in id and text.
    """
    return _mixed(docs, weights, max_epochs, sort_rows, bins, seed).select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("n_times")).alias("taken"), "n_times")


def repeated_by_mix(docs: DataFrame, **options) -> DataFrame:
    """The rows of ``docs``, all columns, each as many times as ``mix`` takes it.

    Rows are found again by id and text, so null and repeated ids and columns of
    any name are safe; rows equal in id, text and source get equal numbers, the
    greatest of theirs.
    """
    times = _mixed(docs, **options).groupBy("source", "id0", "text_hash").agg(F.max("n_times").cast("int").alias("n_times")).where("n_times > 0")
    rows = docs.select(F.struct(*docs.columns).alias("row"), F.col("source").alias("of"), *row_key(docs)).alias("d")
    same = F.col("d.of").eqNullSafe(F.col("t.source")) & (F.col("d.id0") == F.col("t.id0")) & (F.col("d.text_hash") == F.col("t.text_hash"))
    rows = rows.join(times.alias("t"), same).select("row", F.explode(F.sequence(F.lit(1), "n_times")).alias("nth"))
    return rows.select("row.*")


def _mixed(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), max_epochs: int = 3, sort_rows: int = 4_000, bins: int = 512, seed: int = 7) -> DataFrame:
    u = (F.shiftrightunsigned(F.xxhash64(F.col("doc_id"), F.col("text"), F.lit(seed)), 11) + 0.5) / float(1 << 53)
    drawn = docs.select("doc_id", "source", *row_key(docs), n_words(F.col("text")).alias("size"), (-F.log(u) / text_weight(F.col("text"))).alias("draw"))
    drawn = materialise(drawn, "drawn")
    sources = materialise(drawn.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("rows"), F.min("draw").alias("lo"), F.max("draw").alias("hi")), "sources")
    plan = source_targets(sources.select("source", "source_size"), weights, max_epochs).alias("t").join(sources.alias("s"), F.col("t.source").eqNullSafe(F.col("s.source")))
    plan = plan.select("t.source", "t.source_size", "target", "rows", "lo", "hi")
    plan = plan.withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0))
    plan = materialise(plan.withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size")), "plan")

    spans = plan.select("source", "rest", "lo", "hi", F.lit(0).cast("long").alias("base"), "rows")
    wide = F.count_if((F.col("rows") > sort_rows) & (F.col("hi") > F.col("lo")) & (F.col("rest") > 0))
    left = spans.agg(wide.alias("n")).first().n
    while left:  # every pass leaves a span within one bin, measured anew, so the number of keys in it falls
        narrow, told = materialise_counting(_narrowed(drawn, spans, bins), "spans", n=wide)
        release(spans)
        spans, left = narrow, told["n"]
    cut = spans.select("source", "lo", "hi", "base")
    plan = plan.select("source", "source_size", "target", "epochs", "rest")
    plan = plan.alias("p").join(cut.alias("c"), F.col("p.source").eqNullSafe(F.col("c.source")), "left").select("p.*", "lo", "hi", "base")
    rows = drawn.alias("d").join(plan.alias("p"), F.col("d.source").eqNullSafe(F.col("p.source"))).select("d.*", "source_size", "target", "epochs", "rest", "lo", "hi", "base")
    at_cut = (F.col("rest") > 0) & (F.col("draw") >= F.col("lo")) & (F.col("draw") <= F.col("hi"))
    running = Window.partitionBy("source").orderBy("draw", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    edge = rows.where(at_cut).withColumn("before", F.col("base") + F.coalesce(F.sum("size").over(running), F.lit(0)))
    fits = F.col("before") + F.col("size") / 2.0 <= F.col("rest")
    # the document that crosses the cut but fits by less than half makes room for those after it
    mine = F.struct("draw", F.coalesce("doc_id", F.lit(-(1 << 62))).alias("doc_id"), "size")
    edge = edge.withColumn("skipped", F.min(F.when((F.col("before") < F.col("rest")) & ~fits, mine)).over(Window.partitionBy("source")))
    room = F.when(mine > F.col("skipped"), F.col("before") - F.col("skipped.size")).otherwise(F.col("before"))
    edge = edge.withColumn("extra", ((room + F.col("size") / 2.0 <= F.col("rest")) & ~F.coalesce(mine == F.col("skipped"), F.lit(False))).cast("int"))
    easy = rows.where(~F.coalesce(at_cut, F.lit(False))).withColumn("extra", F.coalesce((F.col("rest") > 0) & (F.col("draw") < F.col("lo")), F.lit(False)).cast("int"))
    cols = ["doc_id", "source", "id0", "text_hash", "size", "source_size", "target", "epochs", "extra"]
    return easy.select(cols).unionByName(edge.select(cols)).withColumn("n_times", (F.col("epochs") + F.col("extra")).cast("long"))
