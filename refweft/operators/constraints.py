"""Rules that keep references apart, and negative evidence after the fixed point."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refweft.config import ReconConfig
from refweft.functions import comparators as C
from refweft.sources.worlds import ReferenceSet


def coauthor_pairs(refs: ReferenceSet) -> DataFrame:
    """Authors of one article are distinct persons."""
    a = refs.authored.select("article", F.col("pos").alias("p"), F.col("person").alias("u"))
    b = refs.authored.select("article", F.col("pos").alias("q"), F.col("person").alias("v"))
    return a.join(b, "article").where("p < q").select(F.least("u", "v").alias("lo"), F.greatest("u", "v").alias("hi"), F.lit("coauthors").alias("rule"))


def name_pairs(refs: ReferenceSet, candidates: DataFrame) -> DataFrame:
    """Same given and entirely different family name, or the reverse, unless an address is shared.

    Only candidate pairs are judged: others can unite through a third reference
    only, and the negative pass looks at those.
    """
    name = F.col("name")
    at = ["ds"] if refs.dealt else []
    t = refs.persons.select(*at, "ref_id", C.given_part(name).alias("g"), C.family_part(name).alias("f"), F.lower("email").alias("e"))
    lo = t.select(*at, F.col("ref_id").alias("lo"), F.col("g").alias("ga"), F.col("f").alias("fa"), F.col("e").alias("ea"))
    hi = t.select(*at, F.col("ref_id").alias("hi"), F.col("g").alias("gb"), F.col("f").alias("fb"), F.col("e").alias("eb"))
    p = candidates.where("cls = 'Person'").select(*at, "lo", "hi").join(lo, [*at, "lo"]).join(hi, [*at, "hi"])
    full = (F.length("ga") > 1) & (F.length("gb") > 1) & F.col("fa").isNotNull() & F.col("fb").isNotNull()

    def apart(x, y):
        return (C.edit_ratio(F.col(x), F.col(y)) < 500_000) & ~F.startswith(F.col(x), F.col(y)) & ~F.startswith(F.col(y), F.col(x))

    clash = full & (((F.col("ga") == F.col("gb")) & apart("fa", "fb")) | ((F.col("fa") == F.col("fb")) & apart("ga", "gb")))
    same = F.coalesce(F.col("ea") == F.col("eb"), F.lit(False))
    return p.where(clash & ~same).select("lo", "hi", F.lit("names").alias("rule"))


def account_pairs(refs: ReferenceSet, candidates: DataFrame) -> DataFrame:
    """One person has one account on a mail server."""
    at = ["ds"] if refs.dealt else []
    t = refs.persons.where("email is not null").select(*at, "ref_id", C.server(F.col("email")).alias("s"), C.account(F.col("email")).alias("a"))
    lo = t.select(*at, F.col("ref_id").alias("lo"), "s", F.col("a").alias("a_lo"))
    hi = t.select(*at, F.col("ref_id").alias("hi"), F.col("s").alias("s_hi"), F.col("a").alias("a_hi"))
    p = candidates.where("cls = 'Person'").select(*at, "lo", "hi").join(lo, [*at, "lo"]).join(hi, [*at, "hi"])
    clash = (F.col("s") == F.col("s_hi")) & (F.col("a_lo") != F.col("a_hi"))
    return p.where(clash).select("lo", "hi", F.lit("accounts").alias("rule"))


def cannot_link(refs: ReferenceSet, candidates: DataFrame, cfg: ReconConfig, user: DataFrame | None = None) -> DataFrame:
    """``(cls, lo, hi, rule)`` of all active rules and of a user's own list (lo, hi)."""
    parts = []
    if "coauthors" in cfg.constraints:
        parts.append(coauthor_pairs(refs))
    if "names" in cfg.constraints:
        parts.append(name_pairs(refs, candidates))
    if "accounts" in cfg.constraints:
        parts.append(account_pairs(refs, candidates))
    if user is not None:
        parts.append(user.select(F.least("lo", "hi").alias("lo"), F.greatest("lo", "hi").alias("hi"), F.lit("user").alias("rule")))
    out = candidates.sparkSession.createDataFrame([], "lo long, hi long, rule string")
    for p in parts:
        out = out.unionByName(p)
    return out.distinct().withColumn("cls", F.lit("Person")).select("cls", "lo", "hi", "rule")


def derive_non_merge(nodes: DataFrame, edges: DataFrame, non_merge: DataFrame, rules: tuple[tuple[str, str], ...] = ()) -> DataFrame:
    """Pairs with a non-merge real-valued source, for the (src, dst) classes in ``rules``."""
    out = nodes.sparkSession.createDataFrame([], "cls string, lo long, hi long")
    for src, dst in rules:
        hit = edges.where((F.col("dep") == "rv") & (F.col("s_cls") == src) & (F.col("d_cls") == dst))
        bad = non_merge.select(F.col("cls").alias("s_cls"), F.col("lo").alias("s_lo"), F.col("hi").alias("s_hi")).distinct()
        out = out.unionByName(hit.join(bad, ["s_cls", "s_lo", "s_hi"], "left_semi").select(F.col("d_cls").alias("cls"), F.col("d_lo").alias("lo"), F.col("d_hi").alias("hi")))
    return out.distinct()


def wedges(non_merge: DataFrame, scored: DataFrame) -> DataFrame:
    """Each non-merge pair with every third reference that has scored pairs to both.

    ``scored``: cls, lo, hi, sim, merged.  Output: cls, r3, a, b, sim and merged of (a, r3) and (b, r3).
    """
    one = scored.select("cls", F.col("lo").alias("r"), F.col("hi").alias("r3"), "sim", "merged")
    both = one.unionByName(one.select("cls", F.col("r3").alias("r"), F.col("r").alias("r3"), "sim", "merged"))
    bad = non_merge.select("cls", F.col("lo").alias("a"), F.col("hi").alias("b")).distinct()
    left = both.select("cls", F.col("r").alias("a"), "r3", F.col("sim").alias("sim_a"), F.col("merged").alias("merged_a"))
    right = both.select("cls", F.col("r").alias("b"), "r3", F.col("sim").alias("sim_b"), F.col("merged").alias("merged_b"))
    return bad.join(left, ["cls", "a"]).join(right, ["cls", "b", "r3"])


def negative_pass(non_merge: DataFrame, scored: DataFrame, rule: str = "if_merged") -> DataFrame:
    """Pairs (cls, lo, hi) to cut: of each wedge the weaker side, on a tie that of the larger reference.

    With "if_merged" only where the stronger side is merged; with "always" in any case.
    """
    w = wedges(non_merge, scored)
    a_wins = (F.col("sim_a") > F.col("sim_b")) | ((F.col("sim_a") == F.col("sim_b")) & (F.col("a") < F.col("b")))
    if rule == "if_merged":
        w = w.where(F.when(a_wins, F.col("merged_a")).otherwise(F.col("merged_b")))
    loser = F.when(a_wins, F.col("b")).otherwise(F.col("a"))
    return w.select("cls", F.least(loser, "r3").alias("lo"), F.greatest(loser, "r3").alias("hi")).distinct()
