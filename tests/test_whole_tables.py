"""The derived references cover every order line and every event."""

from pyspark.sql import functions as F

from refweft.functions import comparators as C
from refweft.operators import graph as G
from refweft.session import materialise
from refweft.sources.tables import load
from refweft.sources.worlds import citation_world, mail_persons, personal_world


def test_every_order_line_and_event_gives_references(spark, sf_dir):
    lines = {r.id for r in load(spark, sf_dir, "lineitem").select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("id")).distinct().collect()}
    for refs in (personal_world(spark, sf_dir), citation_world(spark, sf_dir)):
        for table in (refs.articles, refs.venues):
            got = [r.ref_id for r in table.select("ref_id").collect()]
            assert len(got) == len(lines) and set(got) == lines
        written = refs.authored.groupBy("article").agg(F.min("pos").alias("p"), F.count("*").alias("n")).collect()
        assert {r.article for r in written} == lines and {(r.p, r.n) for r in written} == {(0, 2), (0, 3)}
    events = {r.event_id for r in load(spark, sf_dir, "events").select("event_id").collect()}
    mail = mail_persons(spark, sf_dir).select("event_id", "side").collect()
    assert len(mail) == 2 * len(events) and {(r.event_id, r.side) for r in mail} == {(e, s) for e in events for s in (0, 1)}


def test_references_keep_their_gold_over_all_orders(spark, sf_dir):
    refs = personal_world(spark, sf_dir)
    ids = refs.gold.groupBy("cls", "ref_id").count()
    assert ids.where("count > 1").count() == 0
    names = {r.ds for r in refs.articles.select("ds").distinct().collect()}
    assert {n[0] for n in names} == set("ABCD") and len(names) == 25
    sizes = [r["count"] for r in refs.persons.groupBy("ds").count().collect()]
    assert max(sizes) < 1_000  # data sets are bounded, whatever the scale


def test_value_pairs_once(spark, sf_dir):
    """Values that share several keys meet once, and their score is that of the comparator on the values themselves."""
    refs = personal_world(spark, sf_dir, materialise)
    alone = {"name": C.cmp_name, "email": C.cmp_email, "name_email": C.cmp_name_email, "title": C.cmp_title, "pages": C.cmp_pages, "venue_name": C.cmp_venue}
    for e in G.EVIDENCE:
        rows = G.value_pairs(refs, e, 400_000).withColumn("again", alone[e.name](F.col("a"), F.col("b")))
        told = rows.groupBy("ds", "a", "b").agg(F.count("*").alias("n"), F.count_if(~F.col("sim").eqNullSafe(F.col("again"))).alias("off")).agg(F.max("n"), F.sum("off"), F.count("*")).first()
        assert told[0] == 1 and told[1] == 0 and told[2] > 0, (e.name, told)
