"""Propagation of decisions over the pair graph, in rounds.

A round re-scores the woken pairs of one lane against a frozen snapshot and
wakes their neighbours: real-valued ones on a rise, boolean ones on a merge.
Scores only rise, so rounds reach the same least fixed point as one-at-a-time
processing when evidence is positive only.  A round is a handful of equi-joins
on pair keys over the frontier; one small count reaches the driver.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refweft.config import CLASSES, ONE, ReconConfig
from refweft.functions.scoring import real_valued, total
from refweft.session import materialise_counting

KEY = ["cls", "lo", "hi"]
INACTIVE, FRONT, BACK = -1, 0, 1
NODE = ["cls", "ds", "lo", "hi", "x1", "x2", "x3", "has1", "has2", "has3", "deg", "sim", "merged", "banned", "lane"]


def stratum() -> Column:
    out = F.lit(0)
    for c in CLASSES:
        out = F.when(F.col("cls") == c.name, c.stratum).otherwise(out)
    return out


def initial_state(nodes: DataFrame, banned: DataFrame, cfg: ReconConfig, degrees: DataFrame | None = None) -> DataFrame:
    """All pairs active at score 0, except non-merge pairs, which never are; non-merge pairs without evidence join."""
    keys = banned.select(*KEY).distinct().withColumn("banned", F.lit(True))
    out = nodes.join(keys, KEY, "full").withColumn("banned", F.coalesce("banned", F.lit(False)))
    for h in ("has1", "has2", "has3"):
        out = out.withColumn(h, F.coalesce(h, F.lit(False)))
    if degrees is not None:
        lo, hi = (degrees.select(F.lit("Person").alias("cls"), F.col("person").alias(s), F.col("n").alias("deg_" + s)) for s in ("lo", "hi"))
        out = out.join(lo, ["cls", "lo"], "left").join(hi, ["cls", "hi"], "left").withColumn("deg", F.least("deg_lo", "deg_hi"))
    else:
        out = out.withColumn("deg", F.lit(None).cast("long"))
    out = out.withColumn("sim", F.lit(0).cast("long")).withColumn("merged", F.lit(False))
    return out.withColumn("lane", F.when(F.col("banned"), INACTIVE).otherwise(BACK)).select(*NODE)


def gather(picked: DataFrame, nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """Incoming evidence of the picked pairs: merged strong and weak sources, best author and venue scores."""
    d = picked.select(*[F.col(k).alias("d_" + k) for k in KEY])
    src = nodes.select(*[F.col(k).alias("s_" + k) for k in KEY], F.col("sim").alias("s_sim"), F.col("merged").alias("s_merged"))
    e = edges.join(d, ["d_cls", "d_lo", "d_hi"], "left_semi").join(src, ["s_cls", "s_lo", "s_hi"], "left")
    same = F.col("s_lo") == F.col("s_hi")
    e = e.withColumn("s_sim", F.when(same, ONE).otherwise(F.col("s_sim"))).withColumn("s_merged", same | F.coalesce("s_merged", F.lit(False)))
    return e.groupBy("d_cls", "d_lo", "d_hi").agg(
        F.count_if((F.col("dep") == "sb") & F.col("s_merged")).alias("n_sb"),
        F.count_if((F.col("dep") == "wb") & F.col("s_merged")).alias("n_wb"),
        F.max(F.when((F.col("dep") == "rv") & (F.col("s_cls") == "Person"), F.col("s_sim"))).alias("author"),
        F.max(F.when((F.col("dep") == "rv") & (F.col("s_cls") == "Venue"), F.col("s_sim"))).alias("venue"),
    )


def decide(picked: DataFrame, evidence: DataFrame | None, cfg: ReconConfig) -> DataFrame:
    """New score and status of the picked pairs: cls, lo, hi, old, new, merges."""
    if evidence is not None:
        ev = evidence.select(*[F.col("d_" + k).alias(k) for k in KEY], "n_sb", "n_wb", "author", "venue")
        rows = picked.join(ev, KEY, "left")
    else:
        rows = picked.select("*", *[F.lit(None).cast("long").alias(c) for c in ("n_sb", "n_wb", "author", "venue")])
    rows = rows.withColumn("rv", real_valued(cfg))
    score = total(cfg, F.col("rv"), F.coalesce("n_sb", F.lit(0)), F.coalesce("n_wb", F.lit(0)), F.col("deg"))
    new = F.greatest("sim", score)
    return rows.select(*KEY, "rv", F.col("sim").alias("old"), new.alias("new"), (~F.col("merged") & (new >= cfg.merge_ref)).alias("merges"), (F.col("merged") | (new >= cfg.merge_ref)).alias("now_merged"))


def wake(delta: DataFrame, edges: DataFrame, cfg: ReconConfig) -> DataFrame:
    """Pairs to wake and their lane: cls, lo, hi, woken, by_rv, by_sb, by_wb."""
    up = delta.where((F.col("new") > F.col("old") + cfg.epsilon) | F.col("merges"))
    s = up.select(*[F.col(k).alias("s_" + k) for k in KEY], "merges", (F.col("new") > F.col("old") + cfg.epsilon).alias("rises"))
    e = edges.join(s, ["s_cls", "s_lo", "s_hi"])
    real = F.col("dep") == "rv"
    e = e.where(F.when(real, F.col("rises")).otherwise(F.col("merges"))) if cfg.policy == "typed" else e.where("rises or merges")
    return e.groupBy(*[F.col("d_" + k).alias(k) for k in KEY]).agg(
        F.min(F.when(F.col("dep") == "sb", FRONT).otherwise(BACK)).alias("woken"),
        F.count_if(F.col("dep") == "rv").alias("by_rv"), F.count_if(F.col("dep") == "sb").alias("by_sb"), F.count_if(F.col("dep") == "wb").alias("by_wb"),
    )


def apply_round(nodes: DataFrame, delta: DataFrame, woken: DataFrame | None, cfg: ReconConfig) -> DataFrame:
    """Nodes after a round: scores and statuses set, evaluated pairs inactive, woken ones active."""
    d = delta.select(*KEY, F.col("new").alias("d_new"), F.col("now_merged").alias("d_merged"))
    rows = nodes.join(d, KEY, "left")
    rows = rows.withColumn("lane", F.when(F.col("d_new").isNotNull(), INACTIVE).otherwise(F.col("lane")))
    rows = rows.withColumn("sim", F.coalesce("d_new", "sim")).withColumn("merged", F.coalesce("d_merged", "merged"))
    if woken is not None:
        rows = rows.join(woken.select(*KEY, "woken"), KEY, "left")
        open_ = ~F.col("banned") & (F.col("sim") < ONE) & F.col("woken").isNotNull()
        if not cfg.wake_merged:
            open_ = open_ & ~F.col("merged")
        lane = F.when(F.col("lane") == INACTIVE, F.col("woken")).otherwise(F.least("lane", "woken"))
        rows = rows.withColumn("lane", F.when(open_, lane).otherwise(F.col("lane")))
    return rows.select(*NODE)


LANES = {f"lane{lane}_{c.stratum}": (lane, c) for lane in (FRONT, BACK) for c in CLASSES}


def write_state(nodes: DataFrame, tag: str = "state") -> tuple[DataFrame, dict[tuple[int, int], int]]:
    """Materialised nodes and, taken on the way, the active pairs by (lane, stratum)."""
    counts = {name: F.count_if((F.col("lane") == lane) & (F.col("cls") == c.name)) for name, (lane, c) in LANES.items()}
    out, told = materialise_counting(nodes, tag, **counts)
    return out, {(LANES[k][0], LANES[k][1].stratum): n for k, n in told.items() if n}


def choose(nodes: DataFrame, active: dict[tuple[int, int], int], cfg: ReconConfig, step: int) -> DataFrame:
    """The frontier of this round by the order in force."""
    on = nodes.where(F.col("lane") != INACTIVE)
    single_pass = not cfg.propagates
    if cfg.order == "priority" and any(lane == FRONT for lane, _ in active):
        return on.where(F.col("lane") == FRONT)
    if single_pass or (cfg.order in ("strata", "priority") and step < len(CLASSES)):
        return on.where(stratum() == min(s for _, s in active))
    return on


def pooled_state(nodes: DataFrame, hooks: DataFrame) -> DataFrame:
    """Nodes re-keyed by representative: values and associations pooled, duplicate pairs folded, touched pairs woken."""
    lo, hi = (hooks.select("cls", F.col("ref").alias(s), F.col("rep").alias("rep_" + s)) for s in ("lo", "hi"))
    rows = nodes.join(lo, ["cls", "lo"], "left").join(hi, ["cls", "hi"], "left")
    touched = F.col("rep_lo").isNotNull() | F.col("rep_hi").isNotNull()
    a, b = F.coalesce("rep_lo", "lo"), F.coalesce("rep_hi", "hi")
    rows = rows.select("cls", "ds", F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi"), *NODE[4:], touched.alias("touched")).where("lo != hi")
    biggest = [F.max(c).alias(c) for c in ("x1", "x2", "x3", "has1", "has2", "has3", "deg", "sim", "merged", "banned")]
    # the data set hangs on the pair; as a key, not a maximum of strings, it leaves the hash aggregate possible
    out = rows.groupBy(*KEY, "ds").agg(*biggest, F.max("touched").alias("touched"), F.min(F.when(F.col("lane") != INACTIVE, F.col("lane"))).alias("on"))
    out = out.withColumn("merged", F.col("merged") & ~F.col("banned"))
    lane = F.when(F.col("banned"), INACTIVE).when(F.col("touched") & (F.col("sim") < ONE), F.coalesce("on", F.lit(BACK))).otherwise(F.coalesce("on", F.lit(INACTIVE)))
    return out.withColumn("lane", lane).select(*NODE)


def pooled_edges(edges: DataFrame, hooks: DataFrame) -> DataFrame:
    """Edges between representatives; what one contact contributes through many references counts once."""
    for side in ("d", "s"):
        for end in ("lo", "hi"):
            m = hooks.select(F.col("cls").alias(f"{side}_cls"), F.col("ref").alias(f"{side}_{end}"), "rep")
            edges = edges.join(m, [f"{side}_cls", f"{side}_{end}"], "left").withColumn(f"{side}_{end}", F.coalesce("rep", f"{side}_{end}")).drop("rep")
    cols = ["d_cls", F.least("d_lo", "d_hi").alias("d_lo"), F.greatest("d_lo", "d_hi").alias("d_hi"), "s_cls", F.least("s_lo", "s_hi").alias("s_lo"), F.greatest("s_lo", "s_hi").alias("s_hi"), "dep"]
    same = (F.col("d_cls") == F.col("s_cls")) & (F.col("d_lo") == F.col("s_lo")) & (F.col("d_hi") == F.col("s_hi"))
    return edges.select(*cols).where((F.col("d_lo") != F.col("d_hi")) & ~same).distinct()


def hooks_of(nodes: DataFrame) -> DataFrame:
    """(cls, ref, rep): each reference of a merged pair hooks to the least smaller partner."""
    return nodes.where("merged and not banned").groupBy("cls", F.col("hi").alias("ref")).agg(F.min("lo").alias("rep"))

