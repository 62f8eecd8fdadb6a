"""The pair graph as relations.

``values``  distinct attribute values by (ds, etype side), each compared once.
``value_pairs``  etype, ds, a, b, sim: comparable values at or above the insertion threshold.
``nodes``  cls, ds, lo, hi, x1..x3 (largest score by evidence type), has1..has3.
``edges``  dst pair, src pair, dep: which pair bears on which.

Values meet on blocking keys, references meet through value pairs, and
associations are followed only from pairs that exist; no step compares all pairs.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refweft.config import NAME_EMAIL, ReconConfig
from refweft.functions import comparators as C
from refweft.sources.worlds import ReferenceSet


@dataclass(frozen=True)
class EvidenceType:
    """Values of attributes ``left`` and ``right`` of a class, taken apart once each and compared if they share a key."""

    name: str
    cls: str
    slot: int
    left: str
    right: str
    keys_left: object
    keys_right: object
    parts_left: object
    parts_right: object
    match: object
    level: int = 1


def name_keys(name: Column) -> Column:
    """First consonants of the family with the initial; names of one word meet by that word."""
    family = C.family_part(name)
    whole = F.concat(F.lit("f:"), F.substring(C.skeleton(family), 1, 4), F.substring(C.given_part(name), 1, 1))
    return F.array(F.when(family.isNull(), F.concat(F.lit("1:"), F.lower(name))).otherwise(whole))


def name_account_keys(name: Column) -> Column:
    return F.array(F.substring(C.skeleton(C.family_part(name)), 1, 4))


def account_keys(email: Column) -> Column:
    """First four consonants of each part of the account, and the first two, which is all that a short family has."""
    parts = F.split(C.account(email), "_")
    return F.array_distinct(F.concat(F.transform(parts, lambda p: F.substring(C.skeleton(p), 1, 4)), F.transform(parts, lambda p: F.substring(C.skeleton(p), 1, 2))))


def email_keys(email: Column) -> Column:
    """First four consonants of each part of the account."""
    return F.array_distinct(F.transform(F.split(C.account(email), "_"), lambda p: F.substring(C.skeleton(p), 1, 4)))


def title_keys(title: Column) -> Column:
    """Neighbouring word pairs."""
    w = F.split(F.lower(title), " ")
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.size(w) - 1, F.lit(1))), lambda i: F.array_join(F.slice(w, i, 2), " ")))


def pages_keys(pages: Column) -> Column:
    return F.array(F.substring_index(pages, "-", 1))


def venue_keys(name: Column) -> Column:
    """Last word, and the first three initials (an acronym: its first three letters)."""
    words = F.split(F.lower(name), " ")
    heads = F.substring(F.array_join(F.transform(words, lambda w: F.substring(w, 1, 1)), ""), 1, 3)
    letters = F.substring(F.translate(F.lower(name), "0123456789", ""), 1, 3)
    return F.array_distinct(F.array(F.concat(F.lit("w:"), F.element_at(words, -1)), F.concat(F.lit("a:"), F.when(F.size(words) > 1, heads).otherwise(letters))))


EVIDENCE = (
    EvidenceType("name", "Person", 1, "name", "name", name_keys, name_keys, C.name_parts, C.name_parts, C.match_names),
    EvidenceType("email", "Person", 2, "email", "email", email_keys, email_keys, C.email_parts, C.email_parts, C.match_emails),
    EvidenceType("name_email", "Person", 3, "name", "email", name_account_keys, account_keys, C.name_parts, C.email_parts, C.match_name_email, NAME_EMAIL),
    EvidenceType("title", "Article", 1, "title", "title", title_keys, title_keys, C.title_parts, C.title_parts, C.match_titles),
    EvidenceType("pages", "Article", 2, "pages", "pages", pages_keys, pages_keys, C.pages_parts, C.pages_parts, C.match_pages),
    EvidenceType("venue_name", "Venue", 1, "name", "name", venue_keys, venue_keys, C.venue_parts, C.venue_parts, C.match_venues),
)


def class_refs(refs: ReferenceSet, cls: str) -> DataFrame:
    return {"Person": refs.persons, "Article": refs.articles, "Venue": refs.venues}[cls]


def evidence_types(cfg: ReconConfig) -> list[EvidenceType]:
    return [e for e in EVIDENCE if e.cls in cfg.classes and e.level <= cfg.evidence]


def value_pairs(refs: ReferenceSet, e: EvidenceType, threshold: int) -> DataFrame:
    """``(ds, a, b, sim)``: each comparable pair of distinct values scored once.

    Same-attribute pairs are ordered, a <= b, and include (a, a).  Two values that
    share several keys meet under the least of them only, so no pair is repeated
    and none is shuffled.  Values are small beside their pairs: the number of
    partitions is stated, as one fitted to their bytes would leave cores idle.
    Tables dealt by data set are not dealt again.
    """
    table = class_refs(refs, e.cls)
    tasks = int(table.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def side(column: str, name: str, keys, parts) -> DataFrame:
        x = table.select("ds", F.col(column).alias(name)).where(F.col(name).isNotNull()).distinct()
        x = x.select("ds", name, F.array_compact(keys(F.col(name))).alias(f"keys_{name}"), parts(F.col(name)).alias(f"parts_{name}"))
        x = x.withColumn("key", F.explode(f"keys_{name}"))
        return x if refs.dealt else x.repartition(tasks, "ds", "key")

    a, b = side(e.left, "a", e.keys_left, e.parts_left), side(e.right, "b", e.keys_right, e.parts_right)
    pairs = a.join(b, ["ds", "key"]).where(F.array_min(F.array_intersect("keys_a", "keys_b")) == F.col("key"))
    if e.left == e.right:
        pairs = pairs.where("a <= b")
    return pairs.select("ds", "a", "b", e.match(F.col("parts_a"), F.col("parts_b")).alias("sim")).where(F.col("sim") >= threshold)


def _lifted(refs: ReferenceSet, e: EvidenceType, pairs: DataFrame, facts: tuple[str | None, ...] = ()) -> DataFrame:
    """``lifted``, with the named attributes of one side as l1.. and of the other as h1.., as strings."""
    table = class_refs(refs, e.cls)

    def told(side: str) -> list[Column]:
        return [(F.col(c) if c else F.lit(None)).cast("string").alias(f"{side}{i}") for i, c in enumerate(facts, 1)]

    left = table.select("ds", F.col(e.left).alias("a"), F.col("ref_id").alias("r"), *told("l"))
    right = table.select("ds", F.col(e.right).alias("b"), F.col("ref_id").alias("s"), *told("h"))
    rows = pairs.join(left, ["ds", "a"]).join(right, ["ds", "b"]).where("r != s")
    if e.left == e.right:
        rows = rows.where("a < b or r < s")
    both = [f"{side}{i}" for side in "lh" for i in range(1, len(facts) + 1)]
    return rows.select(F.lit(e.cls).alias("cls"), "ds", F.least("r", "s").alias("lo"), F.greatest("r", "s").alias("hi"), F.lit(e.slot).alias("slot"), "sim", *both)


def lifted(refs: ReferenceSet, e: EvidenceType, pairs: DataFrame) -> DataFrame:
    """Value pairs as evidence rows (cls, ds, lo, hi, slot, sim) of reference pairs."""
    return _lifted(refs, e, pairs)


def lifted_totals(refs: ReferenceSet, e: EvidenceType, pairs: DataFrame) -> DataFrame:
    """(cls, edges, total): number and summed scores of the ``lifted`` rows, from the counts of the values; no row is lifted."""
    table, one = class_refs(refs, e.cls), F.count("*")
    left = table.groupBy("ds", F.col(e.left).alias("a")).agg(one.alias("na"))
    right = table.groupBy("ds", F.col(e.right).alias("b")).agg(one.alias("nb"))
    rows = pairs.join(left, ["ds", "a"]).join(right, ["ds", "b"])
    if e.left == e.right:
        n = F.when(F.col("a") < F.col("b"), F.col("na") * F.col("nb")).otherwise(F.expr("na * (na - 1) div 2"))
    else:  # a reference with both values is no pair
        rows = rows.join(table.groupBy("ds", F.col(e.left).alias("a"), F.col(e.right).alias("b")).agg(one.alias("own")), ["ds", "a", "b"], "left")
        n = F.col("na") * F.col("nb") - F.coalesce("own", F.lit(0))
    rows = rows.select(F.lit(e.cls).alias("cls"), n.alias("n"), "sim").where("n > 0")
    return rows.groupBy("cls").agg(F.sum("n").alias("edges"), F.sum(F.col("n") * F.col("sim")).alias("total"))


def atomic_evidence(refs: ReferenceSet, cfg: ReconConfig) -> DataFrame:
    """Evidence rows of all types; a reference pair exists if it has one (so none is isolated)."""
    out = None
    for e in evidence_types(cfg):
        rows = lifted(refs, e, value_pairs(refs, e, cfg.insert_threshold))
        out = rows if out is None else out.unionByName(rows)
    return out


_FACTS = {"Person": ("name", "email", None), "Article": ("title", "pages", "year"), "Venue": ("name", "year", "location")}


def dealt_pairs(table: DataFrame, kinds: list[EvidenceType], threshold: int) -> DataFrame:
    """(ds, slot, a, b, sim): the value pairs of all types of a class, of a dealt table, in one join without a union.

    No step shuffles: every join and group has the data set in its keys.
    """
    slot = F.col("slot")

    def of_slot(make) -> Column:
        out = F.lit(None)
        for e in kinds:
            out = F.when(slot == e.slot, make(e)).otherwise(out)
        return out

    def side(attr: str, name: str) -> DataFrame:
        value, parts, fields = F.col(name), {}, {}
        for e in kinds:
            made = getattr(e, f"parts_{attr}")
            parts[e.name], of = made(value), table.select(made(F.col(getattr(e, attr))).alias("p")).schema["p"].dataType
            fields[e.name] = {f.name: f.dataType for f in of.fields}
        every = {f: kind for one in fields.values() for f, kind in one.items()}

        def whole(e: EvidenceType) -> Column:  # the parts of all types as one structure
            return F.struct(*[(parts[e.name][f] if f in fields[e.name] else F.lit(None)).cast(kind).alias(f) for f, kind in every.items()])

        cells = F.array(*[F.struct(F.lit(e.slot).alias("slot"), F.col(getattr(e, attr)).alias(name)) for e in kinds])
        x = table.select("ds", F.inline(cells)).where(F.col(name).isNotNull()).distinct()
        x = x.select("ds", "slot", name, of_slot(lambda e: F.array_compact(getattr(e, f"keys_{attr}")(value))).alias(f"keys_{name}"), of_slot(whole).alias(f"parts_{name}"))
        return x.withColumn("key", F.explode(f"keys_{name}"))

    same = slot.isin([e.slot for e in kinds if e.left == e.right])
    met = side("left", "a").join(side("right", "b"), ["ds", "slot", "key"]).where(F.array_min(F.array_intersect("keys_a", "keys_b")) == F.col("key")).where(~same | F.expr("a <= b"))
    return met.select("ds", "slot", "a", "b", of_slot(lambda e: e.match(F.col("parts_a"), F.col("parts_b"))).alias("sim")).where(F.col("sim") >= threshold)


def _dealt_rows(refs: ReferenceSet, kinds: list[EvidenceType], threshold: int, facts: tuple[str | None, ...]) -> DataFrame:
    """What ``_lifted`` gives for the value pairs of all types of a class, of dealt tables; no step shuffles."""
    table = class_refs(refs, kinds[0].cls)
    same = F.col("slot").isin([e.slot for e in kinds if e.left == e.right])

    def rows(attr: str, name: str, *more: Column) -> DataFrame:
        cells = F.array(*[F.struct(F.lit(e.slot).alias("slot"), F.col(getattr(e, attr)).alias(name)) for e in kinds])
        return table.select("ds", *more, F.inline(cells)).where(F.col(name).isNotNull())

    def told(side: str) -> list[Column]:
        return [(F.col(c) if c else F.lit(None)).cast("string").alias(f"{side}{i}") for i, c in enumerate(facts, 1)]

    pairs = dealt_pairs(table, kinds, threshold)
    left, right = rows("left", "a", F.col("ref_id").alias("r"), *told("l")), rows("right", "b", F.col("ref_id").alias("s"), *told("h"))
    out = pairs.join(left, ["ds", "slot", "a"]).join(right, ["ds", "slot", "b"]).where("r != s").where(~same | F.expr("a < b or r < s"))
    both = [f"{side}{i}" for side in "lh" for i in range(1, len(facts) + 1)]
    return out.select(F.lit(kinds[0].cls).alias("cls"), "ds", F.least("r", "s").alias("lo"), F.greatest("r", "s").alias("hi"), "slot", "sim", *both)


def _node_rows(cls: str, rows: DataFrame) -> DataFrame:
    """Evidence rows with the scores of their slots and of the facts of both sides, and what both sides have."""
    has = {i: F.col(f"l{i}").isNotNull() & F.col(f"h{i}").isNotNull() for i in (1, 2, 3)}
    x2 = x3 = F.lit(None)
    if cls == "Person":
        has[3] = (F.col("l1").isNotNull() & F.col("h2").isNotNull()) | (F.col("h1").isNotNull() & F.col("l2").isNotNull())
    elif cls == "Article":
        x3 = F.when(has[3], C.cmp_year(F.col("l3").cast("int"), F.col("h3").cast("int")))
    else:  # venues of years more than one apart are no plausible pair
        rows = rows.where(~has[2] | (F.abs(F.col("l2").cast("int") - F.col("h2").cast("int")) <= 1))
        x2, x3 = F.when(has[2], C.cmp_same(F.col("l2"), F.col("h2"))), F.when(has[3], C.cmp_same(F.col("l3"), F.col("h3")))
    scores = [F.when(F.col("slot") == i, F.col("sim")) for i in (1, 2, 3)]
    scores = [scores[0], *(F.coalesce(x.cast("long"), s) for x, s in ((x2, scores[1]), (x3, scores[2])))]
    return rows.select("cls", "ds", "lo", "hi", *[x.cast("long").alias(f"x{i}") for i, x in enumerate(scores, 1)], *[has[i].alias(f"has{i}") for i in (1, 2, 3)])


def _pooled(rows: DataFrame) -> DataFrame:
    return rows.groupBy("cls", "ds", "lo", "hi").agg(*[F.max(f"{x}{i}").alias(f"{x}{i}") for x in ("x", "has") for i in (1, 2, 3)])


def atomic_nodes(refs: ReferenceSet, cfg: ReconConfig) -> DataFrame:
    """Pair nodes with the largest score of each evidence type and what both sides have.

    Years and locations never make a pair by themselves; they are compared on
    the pairs that other evidence makes.  What a pair's sides have comes with its
    evidence rows, so the pairs are not joined with their references again.
    """
    types, out = evidence_types(cfg), None
    if refs.dealt:
        for cls in dict.fromkeys(e.cls for e in types):
            one = _pooled(_node_rows(cls, _dealt_rows(refs, [e for e in types if e.cls == cls], cfg.insert_threshold, _FACTS[cls])))
            out = one if out is None else out.unionByName(one)
        return out
    for e in types:
        rows = _node_rows(e.cls, _lifted(refs, e, value_pairs(refs, e, cfg.insert_threshold), _FACTS[e.cls]))
        out = rows if out is None else out.unionByName(rows)
    return _pooled(out)


def contact_lists(refs: ReferenceSet, cfg: ReconConfig) -> DataFrame:
    """(person, contact), distinct, of any width."""
    return refs.contacts.distinct()


def spread(pairs: DataFrame, side: str, lists: DataFrame, width: int) -> DataFrame:
    """Pairs with the ``target`` of each row (``side``, target) of their own list.

    A list wider than ``width`` meets its pairs in slices of about that width, so
    that no join key holds a whole wide list; every row counts.
    """
    slices = lists.groupBy(side).agg(F.ceil(F.count("*") / width).cast("int").alias("slices"))
    rows = lists.join(slices, side).withColumn("slice", F.pmod(F.xxhash64("target"), "slices").cast("int")).drop("slices")
    dealt = pairs.join(slices, side).withColumn("slice", F.explode(F.sequence(F.lit(0), F.col("slices") - 1))).drop("slices")
    return dealt.join(rows, [side, "slice"]).drop("slice")


def association_edges(refs: ReferenceSet, nodes: DataFrame, cfg: ReconConfig, deps: tuple[str, ...] | None = None) -> DataFrame:
    """Directed edges between pair nodes: (d_cls, d_lo, d_hi, s_cls, s_lo, s_hi, dep), of all kinds or those in ``deps``.

    Built from pairs that exist: two joins to the associations of either side,
    then a look-up of the target pair.  A shared target gives an identity source
    (s_lo = s_hi), which counts as merged and has no edge back.  Of dealt tables
    the joins have the data set in their keys, and the edges keep it.
    """
    at = ["ds"] if refs.dealt else []
    pair = nodes.select("cls", *at, "lo", "hi")
    rules = {(d.src, d.dst): d.dep for d in cfg.dependencies() if deps is None or d.dep in deps}
    out = []

    def linked(cls: str, assoc: DataFrame, own: str, target: str, target_cls: str) -> DataFrame:
        """Pairs of ``cls`` with the existing or identical pairs of their targets."""
        p = pair.where(F.col("cls") == cls).select(*at, "lo", "hi")
        x = assoc.select(*at, F.col(own).alias("lo"), F.col(target).alias("target"))
        y = assoc.select(*at, F.col(own).alias("hi"), F.col(target).alias("target"))
        if cls == "Person" and not refs.dealt:
            met = spread(spread(p, "lo", x, cfg.max_contacts).withColumnRenamed("target", "u"), "hi", y, cfg.max_contacts).withColumnRenamed("target", "v")
        else:
            met = p.join(x.withColumnRenamed("target", "u"), [*at, "lo"]).join(y.withColumnRenamed("target", "v"), [*at, "hi"])
        rows = met.select(*at, "lo", "hi", F.least("u", "v").alias("t_lo"), F.greatest("u", "v").alias("t_hi")).distinct()
        known = pair.where(F.col("cls") == target_cls).select(*at, F.col("lo").alias("t_lo"), F.col("hi").alias("t_hi"))
        return rows.where("t_lo != t_hi").join(known, [*at, "t_lo", "t_hi"]).select(*at, "lo", "hi", "t_lo", "t_hi").unionByName(rows.where("t_lo = t_hi"))

    def edge(rows, dst, d_lo, d_hi, src, s_lo, s_hi, dep):
        return rows.select(*at, F.lit(dst).alias("d_cls"), F.col(d_lo).alias("d_lo"), F.col(d_hi).alias("d_hi"), F.lit(src).alias("s_cls"), F.col(s_lo).alias("s_lo"), F.col(s_hi).alias("s_hi"), F.lit(dep).alias("dep"))

    for assoc, target, cls in ((refs.authored.select(*at, "article", "person"), "person", "Person"), (refs.published, "venue", "Venue")):
        if ("Article", cls) in rules or (cls, "Article") in rules:
            rows = linked("Article", assoc, "article", target, cls)
            if (cls, "Article") in rules:
                out.append(edge(rows, "Article", "lo", "hi", cls, "t_lo", "t_hi", rules[cls, "Article"]))
            if ("Article", cls) in rules:
                out.append(edge(rows.where("t_lo != t_hi"), cls, "t_lo", "t_hi", "Article", "lo", "hi", rules["Article", cls]))
    if ("Person", "Person") in rules:
        rows = linked("Person", contact_lists(refs, cfg), "person", "contact", "Person")
        out.append(edge(rows.where("lo != t_lo or hi != t_hi"), "Person", "lo", "hi", "Person", "t_lo", "t_hi", rules["Person", "Person"]))
    found = None
    for x in out:
        found = x if found is None else found.unionByName(x)
    return found


def identity_nodes(edges: DataFrame) -> DataFrame:
    """The identity pairs that edges start from."""
    return edges.where("s_lo = s_hi").select(F.col("s_cls").alias("cls"), F.col("s_lo").alias("lo"), F.col("s_hi").alias("hi")).distinct()


def association_candidates(refs: ReferenceSet, nodes: DataFrame) -> DataFrame:
    """Person pairs without similar values that an existing article pair suggests (the lifted requirement)."""
    p = nodes.where("cls = 'Article'").select("ds", "lo", "hi")
    x, y = (refs.authored.select(F.col("article").alias(s), "pos", F.col("person").alias(n)) for s, n in (("lo", "u"), ("hi", "v")))
    rows = p.join(x, "lo").join(y, ["hi", "pos"]).where("u != v")
    return rows.select(F.lit("Person").alias("cls"), "ds", F.least("u", "v").alias("lo"), F.greatest("u", "v").alias("hi")).distinct()


def prune_isolated(nodes: DataFrame, evidence: DataFrame) -> DataFrame:
    """Nodes that have at least one evidence row."""
    return nodes.join(evidence.select("cls", "lo", "hi").distinct(), ["cls", "lo", "hi"], "left_semi")


def premerge_by_key(table: DataFrame, keys: list[str]) -> DataFrame:
    """``(ref_id, rep)``: references with equal, non-null keys share the least id as representative."""
    whole = F.lit(True)
    for k in keys:
        whole = whole & F.col(k).isNotNull()
    reps = table.where(whole).groupBy("ds", *keys).agg(F.min("ref_id").alias("rep"))
    return table.where(whole).join(reps, ["ds", *keys]).select("ref_id", "rep").unionByName(table.where(~whole).select("ref_id", F.col("ref_id").alias("rep")))
