"""The whole procedure: build the graph, score to the fixed point, cut, close."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from refweft.config import ReconConfig
from refweft.operators import constraints as K
from refweft.operators import graph as G
from refweft.operators import propagate as P
from refweft.operators.closure import clusters_of
from refweft.session import materialise, materialise_counting, release
from refweft.sources.worlds import ReferenceSet


@dataclass(frozen=True)
class Reconciliation:
    """Result: clusters for every reference, the final graph, the merges, the rules and per-round counts."""

    clusters: DataFrame
    nodes: DataFrame
    edges: DataFrame
    merge_log: DataFrame
    cannot_link: DataFrame
    stats: DataFrame


def all_refs(refs: ReferenceSet, cfg: ReconConfig) -> DataFrame:
    out = None
    for cls in cfg.classes:
        one = G.class_refs(refs, cls).select(F.lit(cls).alias("cls"), "ds", "ref_id")
        out = one if out is None else out.unionByName(one)
    return out


def premerged(refs: ReferenceSet, cfg: ReconConfig) -> tuple[ReferenceSet, DataFrame]:
    """References with equal key values (``cfg.premerge_keys``) folded first.

    Returns the reduced set and (cls, lo, hi) of what was folded.
    """
    out, pairs = refs, []
    plan = dict(cfg.premerge_keys)
    for cls in cfg.classes:
        if cls not in plan:
            continue
        attr, keys = {"Person": "persons", "Venue": "venues"}[cls], list(plan[cls])
        table = getattr(out, attr)
        m = materialise(G.premerge_by_key(table, keys), "premerge")
        pairs.append(m.where("ref_id != rep").select(F.lit(cls).alias("cls"), F.col("rep").alias("lo"), F.col("ref_id").alias("hi")))
        out = replace(out, **{attr: table.join(m.where("ref_id = rep").select("ref_id"), "ref_id", "left_semi")})

        def to_rep(df: DataFrame, *cols: str, m: DataFrame = m) -> DataFrame:
            for c in cols:
                df = df.join(m.select(F.col("ref_id").alias(c), "rep"), c, "left").withColumn(c, F.coalesce("rep", c)).drop("rep")
            return df

        if cls == "Person":
            contacts = to_rep(out.contacts, "person", "contact").where("person != contact").distinct()
            out = replace(out, contacts=contacts, authored=to_rep(out.authored, "person"))
        else:
            out = replace(out, published=to_rep(out.published, "venue"))
    folded = pairs[0] if pairs else None
    for p in pairs[1:]:
        folded = folded.unionByName(p)
    return out, folded


def build(refs: ReferenceSet, cfg: ReconConfig, user_rules: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(nodes, edges, cannot_link), materialised, of the references as given."""
    spark = refs.persons.sparkSession
    nodes = materialise(G.atomic_nodes(refs, cfg), "nodes")
    if not cfg.require_atomic and "Article" in cfg.classes and "Person" in cfg.classes:
        more = G.association_candidates(refs, nodes).join(nodes.select(*P.KEY), P.KEY, "left_anti")
        empty = [F.lit(None).cast("long").alias(f"x{i}") for i in (1, 2, 3)] + [F.lit(True).alias("has1"), F.lit(False).alias("has2"), F.lit(False).alias("has3")]
        nodes = materialise(nodes.unionByName(more.select("cls", "ds", "lo", "hi", *empty)), "nodes")
    edges = G.association_edges(refs, nodes, cfg)
    if edges is None:
        edges = spark.createDataFrame([], "d_cls string, d_lo long, d_hi long, s_cls string, s_lo long, s_hi long, dep string")
    edges = materialise(edges, "edges")
    rules = K.cannot_link(refs, nodes, cfg, user_rules) if cfg.constraints and "Person" in cfg.classes or user_rules is not None else spark.createDataFrame([], "cls string, lo long, hi long, rule string")
    rules = materialise(rules, "rules")
    if cfg.derived_non_merge:
        derived = K.derive_non_merge(nodes, edges, rules, cfg.derived_non_merge).withColumn("rule", F.lit("derived"))
        rules = materialise(rules.unionByName(derived), "rules")
    return nodes, edges, rules


def _alias(nodes: DataFrame, members: DataFrame, log: DataFrame, cfg: ReconConfig) -> DataFrame:
    """Pairs (cls, lo, hi, x1) whose value score rises because merged pairs bear the same two values.

    A merged pair of venues rewards the pair of its names; a learnt alias then
    serves every other pair with those names.
    """
    named = log.join(members.select("cls", "ds", "lo", "hi", "a", "b"), P.KEY)
    reward = F.lit(0)
    for cls in cfg.alias_classes:
        reward = F.when(F.col("cls") == cls, cfg.beta_of(cls)).otherwise(reward)
    learnt = named.where("a != b").groupBy("cls", "ds", "a", "b").agg(F.count("*").alias("n"))
    rows = members.join(learnt, ["cls", "ds", "a", "b"]).withColumn("x1", F.least(F.lit(1_000_000), F.col("x1") + F.col("n") * reward).cast("long"))
    return rows.select(*P.KEY, F.col("x1").alias("learnt"))


def _alias_members(refs: ReferenceSet, nodes: DataFrame, cfg: ReconConfig) -> DataFrame | None:
    if "Venue" not in cfg.alias_classes or "Venue" not in cfg.classes or cfg.evidence < 3:
        return None
    t = refs.venues.select("ref_id", "name")
    rows = nodes.where("cls = 'Venue' and x1 is not null").select(*P.KEY, "ds", "x1")
    rows = rows.join(t.select(F.col("ref_id").alias("lo"), F.col("name").alias("p")), "lo").join(t.select(F.col("ref_id").alias("hi"), F.col("name").alias("q")), "hi")
    return materialise(rows.select("cls", "ds", "lo", "hi", "x1", F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b")), "names")


def prepare(refs: ReferenceSet, cfg: ReconConfig) -> tuple[ReferenceSet, DataFrame | None]:
    """References after the key premerge, materialised, and the folded pairs."""
    if not cfg.premerge:
        return refs, None
    small, folded = premerged(refs, cfg)
    return replace(small, **{x: materialise(getattr(small, x), x) for x in ("persons", "venues", "authored", "published", "contacts")}), folded


def reconcile(
    refs: ReferenceSet,
    cfg: ReconConfig = ReconConfig(),
    user_rules: DataFrame | None = None,
    prepared: tuple[ReferenceSet, DataFrame | None] | None = None,
    graph: tuple[DataFrame, DataFrame, DataFrame] | None = None,
) -> Reconciliation:
    """Run the procedure under ``cfg``; raises if ``max_rounds`` do not reach the fixed point.

    Runs that differ in mode or parameters only may share what ``prepare`` and
    ``build`` gave for the same references, evidence and rules.
    """
    spark = refs.persons.sparkSession
    whole = refs
    refs, folded = prepared or prepare(refs, cfg)
    first, edges, rules = graph or build(refs, cfg, user_rules)
    first_edges, members = edges, _alias_members(refs, first, cfg)
    degrees = G.contact_lists(refs, cfg).groupBy("person").agg(F.count("*").alias("n")) if cfg.wb_shape == "relative" else None
    nodes, active = P.write_state(P.initial_state(first, rules, cfg, degrees))
    ruled = bool(cfg.constraints) or user_rules is not None
    merged_by_round, cut_by_round, stats = [], [], []
    reps = spark.createDataFrame([], "cls string, ref long, rep long")
    step = 0
    while active:
        if step >= cfg.max_rounds:
            raise RuntimeError(f"no fixed point in {step} rounds; active pairs by (lane, stratum): {active}")
        picked = P.choose(nodes, active, cfg, step)
        counts = {"evaluated": F.count(F.lit(1)), "raised": F.count_if(F.col("new") > F.col("old")), "merges": F.count_if("merges")}
        delta, told = materialise_counting(P.decide(picked, P.gather(picked, nodes, edges), cfg), "delta", **counts)
        woken = P.wake(delta, edges, cfg) if cfg.propagates and (told["raised"] or told["merges"]) else None
        state, spent = P.apply_round(nodes, delta, woken, cfg), [nodes, delta]
        if told["merges"]:
            merged_by_round.append(materialise(delta.where("merges").select(*P.KEY, F.col("new").alias("sim"), F.lit(step).alias("round")), "log"))
            if cfg.propagates and members is not None:
                state = _learn(state, members, _log(spark, merged_by_round, cut_by_round), reps, cfg)
            if cfg.enriches:
                hooks, cut = _hooks(nodes, merged_by_round[-1], ruled)
                if cut is not None:
                    cut_by_round.append(cut)
                    gone = F.coalesce("cut", F.lit(False))
                    state = state.join(cut.withColumn("cut", F.lit(True)), P.KEY, "left")
                    state = state.withColumn("banned", F.col("banned") | gone).withColumn("merged", F.col("merged") & ~gone).withColumn("lane", F.when(gone, P.INACTIVE).otherwise(F.col("lane")))
                state = P.pooled_state(state.select(*P.NODE), hooks)
                pooled = materialise(P.pooled_edges(edges, hooks), "edges")
                reps, spent = _compose(reps, hooks), [*spent, reps, hooks]
        fresh, active = P.write_state(state)
        if told["merges"] and cfg.enriches:
            if edges is not first_edges:
                spent.append(edges)
            edges = pooled
        nodes = fresh
        release(*spent)
        stats.append((step, told["evaluated"], told["raised"], told["merges"], sum(active.values())))
        step += 1
    stats_df = spark.createDataFrame(stats, "round int, evaluated long, raised long, merged long, active long")
    log = materialise(_log(spark, merged_by_round, cut_by_round), "log")
    release(*merged_by_round, *cut_by_round)
    kept = _cut(log, nodes, rules, cfg) if ruled else log
    pairs = kept.select(*P.KEY)
    if folded is not None:
        pairs = pairs.unionByName(folded)
    return Reconciliation(materialise(clusters_of(all_refs(whole, cfg), pairs), "clusters"), nodes, edges, kept, rules, stats_df)


def _log(spark: SparkSession, merged: list[DataFrame], cut: list[DataFrame]) -> DataFrame:
    """All merges so far but those that were cut again."""
    log = spark.createDataFrame([], "cls string, lo long, hi long, sim long, round int")
    for m in merged:
        log = log.unionByName(m)
    for c in cut:
        log = log.join(c, P.KEY, "left_anti")
    return log


def _hooks(nodes: DataFrame, fresh: DataFrame, ruled: bool) -> tuple[DataFrame, DataFrame | None]:
    """What enrichment folds after a round, unless a rule keeps two of them apart, and the pairs cut for that.

    Two merges that would join the two sides of a non-merge pair through one
    common reference are not both made; the weaker is cut.
    """
    merged = nodes.where("merged and not banned").select(*P.KEY, "sim").unionByName(fresh.select(*P.KEY, "sim"))
    cut = None
    if ruled:
        cut, told = materialise_counting(K.negative_pass(nodes.where("banned").select(*P.KEY), merged.withColumn("merged", F.lit(True)), "if_merged"), "cut", n=F.count(F.lit(1)))
        cut = cut if told["n"] else None
    kept = merged if cut is None else merged.join(cut, P.KEY, "left_anti")
    return materialise(kept.groupBy("cls", F.col("hi").alias("ref")).agg(F.min("lo").alias("rep")), "hooks"), cut


def _compose(reps: DataFrame, hooks: DataFrame) -> DataFrame:
    """References with their representative, after another round of hooks."""
    moved = reps.join(hooks.select("cls", F.col("ref").alias("rep"), F.col("rep").alias("next")), ["cls", "rep"], "left").select("cls", "ref", F.coalesce("next", "rep").alias("rep"))
    fresh = hooks.join(reps.select("cls", "ref"), ["cls", "ref"], "left_anti").select("cls", "ref", "rep")
    return materialise(moved.unionByName(fresh), "reps")


def _learn(nodes: DataFrame, members: DataFrame, log: DataFrame, reps: DataFrame, cfg: ReconConfig) -> DataFrame:
    """Raise the value evidence that merged pairs teach and wake the pairs it lifts, in front."""
    up = _alias(nodes, members, log, cfg)
    for end in ("lo", "hi"):
        m = reps.select("cls", F.col("ref").alias(end), "rep")
        up = up.join(m, ["cls", end], "left").withColumn(end, F.coalesce("rep", end)).drop("rep")
    up = up.select("cls", F.least("lo", "hi").alias("lo"), F.greatest("lo", "hi").alias("hi"), "learnt").groupBy(*P.KEY).agg(F.max("learnt").alias("learnt"))
    rows = nodes.join(up, P.KEY, "left")
    rises = F.col("learnt").isNotNull() & (F.col("learnt") > F.coalesce("x1", F.lit(0))) & ~F.col("banned") & (F.col("sim") < 1_000_000)
    rows = rows.withColumn("lane", F.when(rises, P.FRONT).otherwise(F.col("lane")))
    return rows.withColumn("x1", F.greatest("x1", "learnt")).select(*P.NODE)


def _cut(log: DataFrame, nodes: DataFrame, rules: DataFrame, cfg: ReconConfig) -> DataFrame:
    """The merges that survive the negative pass over rules and pooled non-merge pairs."""
    bad = materialise(rules.select(*P.KEY).unionByName(nodes.where("banned").select(*P.KEY)).distinct(), "bad")
    log = log.join(bad, P.KEY, "left_anti")
    for _ in range(1 if cfg.negative_passes == 1 else cfg.max_rounds):
        scored = log.select(*P.KEY, "sim", F.lit(True).alias("merged"))
        open_ = nodes.where("not merged and not banned").select(*P.KEY, "sim", "merged").join(scored.select(*P.KEY), P.KEY, "left_anti")
        gone = materialise(K.negative_pass(bad, scored.unionByName(open_), cfg.negative_rule), "gone")
        last = cfg.negative_passes == 1 or not log.join(gone, P.KEY, "left_semi").limit(1).count()
        log, bad = log.join(gone, P.KEY, "left_anti"), bad.unionByName(gone).distinct()
        if last:
            break
    return materialise(log, "log")
