"""The rounds against a queue that decides one pair at a time, and blocking against all pairs."""

import duckdb
import pytest
from pyspark.sql import functions as F
from sequential import Queue, closed

from refweft import oracles as O
from refweft.config import ALL_CONSTRAINTS, ReconConfig
from refweft.plans.independent import independent
from refweft.plans.reconcile import build, reconcile
from refweft.session import materialise
from refweft.sources.worlds import ReferenceSet, personal_world

BASE = ReconConfig(premerge=False, alias_classes=(), mode="propagation", constraints=())
DESKS = ["A0", "C2", "D3"]


@pytest.fixture(scope="module")
def refs(spark, sf_dir):
    """Three desktops, whole."""
    r = personal_world(spark, sf_dir, materialise)
    parts = {x: getattr(r, x).where(F.col("ds").isin(DESKS)) for x in ("persons", "articles", "venues", "gold")}
    people, works = parts["persons"].select("ref_id"), parts["articles"].select("ref_id")
    return ReferenceSet(
        **parts,
        authored=r.authored.join(works.withColumnRenamed("ref_id", "article"), "article", "left_semi").select("article", "pos", "person"),
        published=r.published.join(works.withColumnRenamed("ref_id", "article"), "article", "left_semi").select("article", "venue"),
        contacts=r.contacts.join(people.withColumnRenamed("ref_id", "person"), "person", "left_semi").select("person", "contact"),
    )


@pytest.fixture(scope="module")
def graph(refs):
    nodes, edges, rules = build(refs, BASE.with_(constraints=ALL_CONSTRAINTS))
    return (nodes, edges, rules), [r.asDict() for r in nodes.collect()], [r.asDict() for r in edges.collect()], {(r.cls, r.lo, r.hi) for r in rules.collect()}


@pytest.fixture(scope="module")
def people(refs):
    return {(r.cls, r.ref_id) for r in refs.gold.collect()}


def merged_of(result):
    return {(r.cls, r.lo, r.hi): r.sim for r in result.nodes.where("merged").collect()}


@pytest.mark.parametrize("settings", [{}, {"order": "priority"}, {"order": "none", "policy": "basic"}])
def test_rounds_reach_the_fixed_point_of_the_queue(spark, refs, graph, settings):
    (nodes, edges, rules), n, e, _ = graph
    queue = Queue(n, e, typed=settings.get("policy") != "basic")
    want = {k: queue.sim[k] for k in queue.run()}
    assert merged_of(reconcile(refs, BASE.with_(**settings), graph=(nodes, edges, rules.limit(0)))) == want


def test_rules_cut_what_the_queue_cuts(refs, graph, people):
    tables, n, e, bad = graph
    queue = Queue(n, e, bad & {(x["cls"], x["lo"], x["hi"]) for x in n})
    queue.run()
    queue.banned |= bad
    want = closed(people, queue.cut())
    got = {(r.cls, r.ref_id): r.cluster_id for r in reconcile(refs, BASE.with_(constraints=ALL_CONSTRAINTS), graph=tables).clusters.collect()}
    assert got == want


def test_enrichment_never_separates_what_propagation_unites(refs, graph, people):
    """Without rules, folding references only adds evidence: each block of propagation lies in one block of both."""
    (nodes, edges, rules), *_ = graph
    none = rules.limit(0)
    a, b = ({(r.cls, r.ref_id): r.cluster_id for r in reconcile(refs, BASE.with_(mode=m), graph=(nodes, edges, none)).clusters.collect()} for m in ("propagation", "full"))
    into = {}
    assert all(into.setdefault((k[0], a[k]), b[k]) == b[k] for k in people)
    assert len(set(b.items())) == len(people) and len({(k[0], v) for k, v in b.items()}) < len({(k[0], v) for k, v in a.items()})


def test_blocking_loses_hardly_a_baseline_link(spark, refs, sf_dir, people):
    """The baseline on blocks of values against all pairs of a data set, in SQL without any key."""
    from refweft.sources.tables import SCHEMAS

    con = duckdb.connect()
    for t in SCHEMAS:
        con.execute(f"create view {t} as select * from read_parquet('{sf_dir}/{t}.parquet')")
    desks = ", ".join(f"'{d}'" for d in DESKS)
    year = "case when x.year = y.year then 1000000 when abs(x.year - y.year) = 1 then 500000 else 0 end"
    rows = f"""with {O.WORLD},
n as (select 'Person' cls, x.ref_id lo, y.ref_id hi, {O.cmp_name("x.name", "y.name")} x1, {O.cmp_email("x.email", "y.email")} x2, null::bigint x3, x.name is not null and y.name is not null has1, x.email is not null and y.email is not null has2, false has3
    from persons x join persons y on x.ds = y.ds and x.ref_id < y.ref_id where x.ds in ({desks})
  union all select 'Article', x.ref_id, y.ref_id, {O.cmp_title("x.title", "y.title")}, {O.cmp_pages("x.pages", "y.pages")}, {year}, true, x.pages is not null and y.pages is not null, x.year is not null and y.year is not null
    from articles x join articles y on x.ds = y.ds and x.ref_id < y.ref_id where x.ds in ({desks})
  union all select 'Venue', x.ref_id, y.ref_id, {O.cmp_venue("x.name", "y.name")}, case when x.year = y.year then 1000000 else 0 end, case when x.location = y.location then 1000000 else 0 end, true, x.year is not null and y.year is not null, x.location is not null and y.location is not null
    from venues x join venues y on x.ds = y.ds and x.ref_id < y.ref_id where x.ds in ({desks}))
select cls, lo, hi from (select *, case when has1 then x1 end a1, case when has2 then x2 end a2, case when has3 or cls = 'Person' then x3 end a3 from n) where (select {O.rv()} from (select cls, a1 x1, a2 x2, a3 x3, has1, has2, has3)) >= 850000"""
    want = closed(people, con.execute(rows).fetchall())
    got = {(r.cls, r.ref_id): r.cluster_id for r in independent(refs, BASE).collect()}
    lost = [k for k in want if got[k] != want[k]]
    # titles that differ in a letter of every other word share no pair of neighbouring words
    assert {k[0] for k in lost} <= {"Article"} and len(lost) <= 0.005 * len(want), lost


def test_scores_rise_with_their_evidence(spark):
    """Monotone: no score falls when any piece of evidence rises."""
    from refweft.functions.scoring import real_valued, total

    steps, rows = (None, 0, 400_000, 750_000, 1_000_000), []
    for cls in ("Person", "Article", "Venue"):
        for x1 in steps[1:]:
            for x2 in steps[1:]:
                for x3 in steps[1:]:
                    for a in steps[1:]:
                        for b in (0, 1, 3):
                            rows.append((cls, x1, x2, x3, a, a, b))
    df = spark.createDataFrame(rows, "cls string, x1 long, x2 long, x3 long, author long, venue long, n long")
    for h in ("has1", "has2", "has3"):
        df = df.withColumn(h, F.lit(True))
    cfg = ReconConfig()
    df = df.withColumn("rv", real_valued(cfg)).withColumn("s", total(cfg, F.col("rv"), F.col("n"), F.col("n")))
    score = {(r.cls, r.x1, r.x2, r.x3, r.author, r.n): r.s for r in df.collect()}
    up = {0: 400_000, 400_000: 750_000, 750_000: 1_000_000}
    for k, s in score.items():
        assert 0 <= s <= 1_000_000
        for i in (1, 2, 3, 4):
            if k[i] in up:
                assert score[k[:i] + (up[k[i]],) + k[i + 1 :]] >= s, (k, i)
        if k[5] in (0, 1):
            assert score[k[:5] + ({0: 1, 1: 3}[k[5]],)] >= s
