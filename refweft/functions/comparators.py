"""Comparators of attribute values: expressions giving millionths in [0, 1].

All are built-in functions on integers, so they stay in generated code and other
engines repeat them exactly.  A comparator takes its values apart by ``*_parts``
and judges the parts by ``match_*``, so that a join can prepare each distinct
value once and not once a pair.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from refweft.config import ONE


def ratio(num: Column, den: Column) -> Column:
    return F.floor(num.cast("long") * ONE / den).cast("long")


def edit_ratio(a: Column, b: Column) -> Column:
    """1 - edit distance over the longer length."""
    most = F.greatest(F.length(a), F.length(b), F.lit(1))
    return ratio(most - F.levenshtein(a, b), most)


def skeleton(x: Column) -> Column:
    """Lower-case letters without vowels: equal for spellings that differ in vowels only."""
    return F.translate(F.lower(x), "aeiou", "")


def family_part(name: Column) -> Column:
    """Lower-case family name; null for a name of one word."""
    comma, words = F.instr(name, ",") > 0, F.split(F.lower(name), " ")
    return F.when(comma, F.substring_index(F.lower(name), ",", 1)).when(F.size(words) > 1, F.element_at(words, -1))


def given_part(name: Column) -> Column:
    """Lower-case given name or initial, without a full stop."""
    comma = F.instr(name, ",") > 0
    first = F.when(comma, F.trim(F.substring_index(F.lower(name), ",", -1))).otherwise(F.substring_index(F.lower(name), " ", 1))
    return F.replace(first, F.lit("."), F.lit(""))


def name_parts(x: Column) -> Column:
    return F.struct(F.lower(x).alias("whole"), given_part(x).alias("given"), family_part(x).alias("family"))


def match_names(p: Column, q: Column) -> Column:
    ga, gb, fa, fb = p["given"], q["given"], p["family"], q["family"]
    full = (F.length(ga) > 1) & (F.length(gb) > 1)
    prefix = F.startswith(ga, gb) | F.startswith(gb, ga)
    near = F.levenshtein(fa, fb, 1) >= 0
    alone = fa.isNull() | fb.isNull()
    return (
        F.when(alone, F.when(prefix, 500_000).otherwise(0))
        .when((fa == fb) & full & (ga == gb), ONE)
        .when((fa == fb) & full & prefix, 800_000)
        .when(near & full & (ga == gb), 800_000)
        .when((fa == fb) & ~full & prefix, 750_000)
        .when(near & ~full & prefix, 700_000)
        .otherwise(F.floor(edit_ratio(p["whole"], q["whole"]) * 6 / 10))
        .cast("long")
    )


def cmp_name(a: Column, b: Column) -> Column:
    """Names by parts: 1 for equal full names in any order, 0.8 one slip away, 0.75 for a fitting initial."""
    return match_names(name_parts(a), name_parts(b))


def account(email: Column) -> Column:
    return F.substring_index(F.lower(email), "@", 1)


def server(email: Column) -> Column:
    return F.substring_index(F.lower(email), "@", -1)


def email_parts(x: Column) -> Column:
    return F.struct(F.lower(x).alias("whole"), account(x).alias("account"))


def match_emails(p: Column, q: Column) -> Column:
    a, b = p["account"], q["account"]
    return F.when(p["whole"] == q["whole"], ONE).when(a == b, 800_000).otherwise(F.floor(edit_ratio(a, b) * 7 / 10)).cast("long")


def cmp_email(a: Column, b: Column) -> Column:
    """1 for one address, 0.8 for one account on two servers, else 0.7 of the accounts' edit ratio."""
    return match_emails(email_parts(a), email_parts(b))


def match_name_email(p: Column, q: Column) -> Column:
    g, f, acc = p["given"], p["family"], q["account"]
    has_family = F.coalesce(F.contains(acc, f), F.lit(False))
    has_given = F.contains(acc, g) & (F.length(g) > 1)
    initial = (F.length(g) == 1) & (F.startswith(acc, g) | F.contains(acc, F.concat(f, g)))
    return F.when(has_family & has_given, 850_000).when(has_family & initial, 750_000).when(has_family | has_given, 400_000).otherwise(0).cast("long")


def cmp_name_email(name: Column, email: Column) -> Column:
    """Whether the account spells the name: family and full given 0.85, family with a fitting initial 0.75, one of them 0.4."""
    return match_name_email(name_parts(name), email_parts(email))


def tokens(x: Column) -> Column:
    return F.array_distinct(F.split(F.lower(x), " "))


def jaccard(a: Column, b: Column) -> Column:
    return ratio(F.size(F.array_intersect(a, b)), F.greatest(F.size(F.array_union(a, b)), F.lit(1)))


def title_parts(x: Column) -> Column:
    return F.struct(F.lower(x).alias("whole"), tokens(x).alias("words"))


def match_titles(p: Column, q: Column) -> Column:
    ta, tb = p["words"], q["words"]
    shared = F.size(F.array_intersect(ta, tb))
    short = F.least(F.size(ta), F.size(tb))
    overlap = ratio(shared, F.greatest(F.size(ta) + F.size(tb) - shared, F.lit(1)))  # words are distinct
    spelt = F.greatest(overlap, edit_ratio(p["whole"], q["whole"]))
    return F.when(p["whole"] == q["whole"], F.lit(ONE).cast("long")).when((short >= 3) & (shared == short), F.lit(900_000).cast("long")).otherwise(spelt)


def cmp_title(a: Column, b: Column) -> Column:
    """1 for equal titles in any case, 0.9 if one lacks words of the other, else the better of token overlap and edit ratio."""
    return match_titles(title_parts(a), title_parts(b))


def pages_parts(x: Column) -> Column:
    return F.struct(x.alias("whole"), F.substring_index(x, "-", 1).alias("first"))


def match_pages(p: Column, q: Column) -> Column:
    return F.when(p["whole"] == q["whole"], ONE).when(p["first"] == q["first"], 700_000).otherwise(0).cast("long")


def cmp_pages(a: Column, b: Column) -> Column:
    return match_pages(pages_parts(a), pages_parts(b))


def cmp_year(a: Column, b: Column) -> Column:
    return F.when(a == b, ONE).when(F.abs(a - b) == 1, 500_000).otherwise(0).cast("long")


def venue_parts(x: Column) -> Column:
    words = F.split(F.lower(x), " ")
    return F.struct(
        F.lower(x).alias("whole"), tokens(x).alias("words"), F.size(words).alias("n"), (F.instr(x, " ") == 0).alias("single"),
        F.lower(F.translate(x, "0123456789", "")).alias("letters"), F.array_join(F.transform(words, lambda w: F.substring(w, 1, 1)), "").alias("heads"),
    )


def match_acronym(short: Column, long: Column) -> Column:
    return (long["n"] > 1) & short["single"] & (F.length(short["letters"]) > 1) & F.startswith(long["heads"], short["letters"])


def match_venues(p: Column, q: Column) -> Column:
    inside = F.size(F.array_intersect(p["words"], q["words"])) == F.least(F.size(p["words"]), F.size(q["words"]))
    return (
        F.when(p["whole"] == q["whole"], ONE)
        .when(inside, 800_000)
        .when(match_acronym(p, q) | match_acronym(q, p), 600_000)
        .otherwise(F.floor(edit_ratio(p["whole"], q["whole"]) * 5 / 10))
        .cast("long")
    )


def cmp_venue(a: Column, b: Column) -> Column:
    """1 if equal, 0.8 if one's words are among the other's, 0.6 for an acronym, else half the edit ratio."""
    return match_venues(venue_parts(a), venue_parts(b))


def acronym_of(short: Column, long: Column) -> Column:
    """Whether ``short`` (letters before its digits) spells the first letters of words of ``long``."""
    return match_acronym(venue_parts(short), venue_parts(long))


def cmp_same(a: Column, b: Column) -> Column:
    """Locations, and years of venues: equal or not."""
    return F.when(a == b, ONE).otherwise(0).cast("long")


def cmp_shingle(a: Column, b: Column) -> Column:
    """Jaccard coefficient of two arrays of shingles."""
    return jaccard(a, b)


def cmp_cosine(a: Column, b: Column) -> Column:
    """Cosine of two vectors, as a double."""

    def dot(x, y):
        return F.aggregate(F.zip_with(x, y, lambda u, v: u.cast("double") * v.cast("double")), F.lit(0.0), lambda s, z: s + z)

    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))
