"""Scores of pair nodes: a real-valued part by decision branches, plus gated rewards."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from refweft.config import ONE, ReconConfig


def _weighted(parts: list[tuple[int, Column, Column]]) -> Column:
    """Weighted mean in whole millionths over the parts both sides have."""
    top = sum((F.when(has, w * F.coalesce(x, F.lit(0))).otherwise(0) for w, x, has in parts), F.lit(0))
    low = sum((F.when(has, w).otherwise(0) for w, _, has in parts), F.lit(0))
    return F.when(low > 0, F.floor(top / low)).otherwise(0).cast("long")


def rv_person() -> Column:
    """Equal e-mails decide; else the name, supported by e-mail or name-against-e-mail evidence."""
    name, email, cross = (F.coalesce(F.col(x), F.lit(0)) for x in ("x1", "x2", "x3"))
    return (
        F.when(email == ONE, ONE)
        .when(F.col("has1") & F.col("has2"), F.greatest(name, F.floor((6 * name + 4 * email) / 10)))
        .when(F.col("has1") & F.col("x3").isNotNull(), F.greatest(name, F.floor((name + cross) / 2)))
        .when(F.col("has1"), name)
        .when(F.col("has2"), email)
        .otherwise(cross)
        .cast("long")
    )


def rv_person_cross() -> Column:
    """The same, taking the name-against-e-mail score alone where it is the best there is."""
    return F.greatest(rv_person(), F.coalesce("x3", F.lit(0)))


def rv_article() -> Column:
    """Equal title and pages decide; else 7 title, 2 pages, 1 year; authors and venue may lift it."""
    base = F.when((F.col("x1") == ONE) & (F.col("x2") == ONE), ONE).otherwise(
        _weighted([(7, F.col("x1"), F.col("has1")), (2, F.col("x2"), F.col("has2")), (1, F.col("x3"), F.col("has3"))])
    )
    assoc = F.when(F.col("author").isNotNull() & F.col("venue").isNotNull(), F.floor((F.col("author") + F.col("venue")) / 2)).otherwise(F.coalesce("author", "venue"))
    return F.greatest(base, F.when(assoc.isNotNull(), F.floor((8 * base + 2 * assoc) / 10)).otherwise(base)).cast("long")


def rv_venue() -> Column:
    """7 name, 2 year, 1 location; without a common year at most 0.8, which needs a merged article."""
    whole = _weighted([(7, F.col("x1"), F.col("has1")), (2, F.col("x2"), F.col("has2")), (1, F.col("x3"), F.col("has3"))])
    return F.when(F.col("has2"), whole).otherwise(F.floor(whole * 8 / 10)).cast("long")


RV = {"Person": rv_person_cross, "Article": rv_article, "Venue": rv_venue}


def real_valued(cfg: ReconConfig) -> Column:
    """S_rv of a node row, by class; a class may bring its own expression."""
    out = F.lit(0).cast("long")
    own = dict(cfg.score_overrides)
    for cls in cfg.classes:
        out = F.when(F.col("cls") == cls, own.get(cls, RV[cls])()).otherwise(out)
    return out


def _by_class(cfg: ReconConfig, of) -> Column:
    out = F.lit(0)
    for cls in cfg.classes:
        out = F.when(F.col("cls") == cls, of(cls)).otherwise(out)
    return out


def weak_reward(cfg: ReconConfig, n: Column, deg: Column) -> Column:
    """Reward of n merged weak neighbours: linear, tapered (half as much after the first few) or relative to the shorter list."""
    if cfg.wb_shape == "tapered":
        return cfg.gamma * F.least(n, F.lit(cfg.taper)) + F.floor(cfg.gamma / 2 * F.greatest(n - cfg.taper, F.lit(0)))
    if cfg.wb_shape == "relative":
        return F.floor(cfg.gamma * 4 * n / F.greatest(deg, F.lit(1)))
    return cfg.gamma * n


def total(cfg: ReconConfig, rv: Column, n_sb: Column, n_wb: Column, deg: Column | None = None) -> Column:
    """min(1, rv + strong + weak), the rewards only from the class's gate on."""
    strong = n_sb * _by_class(cfg, cfg.beta_of)
    if cfg.sb_guard == "full_names":
        strong = F.when((F.col("cls") == "Person") & (F.coalesce("x1", F.lit(0)) < 800_000), 0).otherwise(strong)
    weak = weak_reward(cfg, n_wb, deg if deg is not None else n_wb)
    return F.least(F.lit(ONE), rv + F.when(rv >= _by_class(cfg, cfg.t_rv_of), strong + weak).otherwise(0)).cast("long")
