"""DuckDB SQL of the registered queries, put together from shared table expressions.

The expressions restate the derivations, comparators and scores in SQL on their
own; nothing here is generated from the Spark plans.
"""

from __future__ import annotations

from refweft.sources.worlds import FAMILY_1, FAMILY_2, FAMILY_3, GIVEN, TITLE_WORDS


def pick(words: str, index: str) -> str:
    return f"(string_split('{words}', ' '))[({index}) + 1]"


def given_of(k: str) -> str:
    return pick(GIVEN, f"{k} % 24")


def family_of(k: str) -> str:
    return f"({pick(FAMILY_1, f'({k} // 24) % 16')} || {pick(FAMILY_2, f'({k} // 384) % 16')} || {pick(FAMILY_3, f'({k} // 6144) % 8')})"


def short_family_of(k: str) -> str:
    return f"({pick(FAMILY_1, f'({k} // 24) % 16')} || substr({pick(FAMILY_2, f'({k} // 384) % 16')}, 1, 1))"


BASE = f"""
lines as materialized (select distinct l_orderkey ok, l_linenumber::bigint ln from lineitem),
base as (select ok, ln, ok * 8 + ln ref_id, ok // 60 blk, {pick('A B C D', '(ok // 60) % 4')} || (ok // 60)::varchar ds, o_custkey % 80 pk, year(o_orderdate) oyear, (c_nationkey % 10 + ok // 60 // 4 % 4 * 5)::bigint nk
  from lines join orders on ok = o_orderkey join customer on c_custkey = o_custkey)"""

ARTICLES = f"""
tm as (select *, ok * 40503 % 1048576 t from base),
tw as (select *, {pick(TITLE_WORDS, "t % 32")} w1, {pick(TITLE_WORDS, "(t // 32) % 32")} w2, {pick(TITLE_WORDS, "(t // 1024) % 32")} w3, {pick(TITLE_WORDS, "(t // 32768) % 32")} w4 from tm),
tc as (select *, upper(substr(w1, 1, 1)) || substr(w1, 2) cap from tw),
articles as materialized (select ds, ref_id,
  case (ok + ln) % 4 when 0 then cap || ' ' || w2 || ' ' || w3 || ' ' || w4 when 1 then w1 || ' ' || w2 || ' ' || w3 || ' ' || w4
    when 2 then cap || ' ' || w2 || ' ' || w3 else substr(cap, 1, 2) || substr(cap, 2, 1) || substr(cap, 3) || ' ' || w2 || ' ' || w3 || ' ' || w4 end title,
  case when ln % 3 <> 0 then (ok % 400)::varchar || '-' || (ok % 400 + 5 + ok % 17)::varchar end pages,
  case when ln % 4 <> 0 then oyear end as year, ok ent from tc)"""

VENUES = f"""
vt as (select *, {pick(TITLE_WORDS, "nk")} topic from base join nation on nk = n_nationkey join region on n_regionkey = r_regionkey),
vl as (select *, 'Intl Conf ' || upper(substr(topic, 1, 1)) || substr(topic, 2) long_name from vt),
venues as materialized (select ds, ref_id, case ln % 3 when 0 then long_name || ' Series' when 1 then long_name else 'IC' || upper(substr(topic, 1, 1)) || nk::varchar end as name,
  case when ln % 5 <> 0 then oyear end as year, case when ln % 2 <> 0 then r_name end as location, nk * 10000 + oyear ent from vl)"""


def name_key(ent: str, blk: str, letter: str) -> str:
    return f"(case when {letter} = 'C' and {ent} % 10 = 9 then {ent} - 1 else {ent} end * 7 % 80 * 8 + {blk} // 4 % 8)"


PERSONS = f"""
au as (select ds, ds[1] letter, blk, ok, ln, oyear, ref_id article, unnest([0, 1, 2]) pos, unnest([pk, (pk + 1 + ok % 3) % 80, case when (ok // 4) % 2 = 0 then (pk + 5) % 80 end]) ent from base),
av as (select *, (ok + 5 * ln + pos) % 6 v0, {name_key("ent", "blk", "letter")} k from au where ent is not null),
aw as (select *, case when letter = 'B' then case when v0 < 3 then 0 else 5 end else v0 end v,
  case when letter = 'C' then substr({given_of("k")}, 1, 3) else {given_of("k")} end g,
  case when letter = 'C' then {short_family_of("k")} when letter = 'D' and ent = 0 and oyear >= 1999 then {family_of("k")} || 'ova' else {family_of("k")} end f from av),
authors as materialized (select ds, article, pos, article * 4 + pos ref_id, ent,
  case v when 0 then g || ' ' || f when 1 then f || ', ' || substr(g, 1, 1) || '.' when 2 then substr(g, 1, 1) || '. ' || f
    when 3 then g || ' ' || substr(f, 1, 1) || '. ' || f when 4 then g || ' ' || substr(f, 1, 2) || substr(f, 2, 1) || substr(f, 3) else f || ', ' || g end as name from aw)"""

MAIL = f"""
ev as (select event_id e, event_id // 40 blk, user_id % 80 p, {pick("A B C D", "(event_id // 40) % 4")} letter from events),
ew as (select *, letter || blk::varchar ds, case when letter = 'D' and p <> 0 and (e // 2) % 2 = 0 then 0 else (p + 1 + (e // 12) % 3) % 80 end q from ev),
ex as (select ds, blk, letter, e, unnest([0, 1]) side, unnest([p, q]) ent from ew),
ek as (select *, {name_key("ent", "blk", "letter")} k, case when letter = 'C' and ent % 10 = 9 then '2' else '' end mark from ex),
ey as (select *, {given_of("k")} g, {family_of("k")} || case when letter = 'D' and ent = 0 and e % 40 >= 20 then 'ova' else '' end f from ek),
mail as materialized (select ds, e, side, 1000000000000 + e * 2 + side ref_id, ent,
  case e % 3 when 1 then lower(substr(g, 1, 3)) when 2 then case when letter = 'C' then substr(g, 1, 3) || ' ' || {short_family_of("k")} else g || ' ' || f end end as name,
  case when (e // 3) % 4 = 3 and letter <> 'B' then lower(g) || '_' || lower(f) || mark || '@post' || (ent % 5)::varchar || '.example.net'
    else lower(f) || lower(g) || mark || '@mail' || (ent % 7)::varchar || '.example.org' end email from ey)"""

WORLD = f"""{BASE}, {ARTICLES}, {VENUES}, {PERSONS}, {MAIL},
persons as materialized (select ds, ref_id, 'article' as source, name, null::varchar email, ent from authors union all select ds, ref_id, 'mail', name, email, ent from mail),
contacts as materialized (select distinct a.ref_id person, b.ref_id contact from authors a join authors b on a.article = b.article and a.ref_id <> b.ref_id
  union select a.ref_id, b.ref_id from mail a join mail b on a.e = b.e and a.side <> b.side),
gold as (select 'Person' cls, ds, ref_id, source, ent from persons union all select 'Article', ds, ref_id, 'article', ent from articles union all select 'Venue', ds, ref_id, 'article', ent from venues)"""


def fam(x: str) -> str:
    return f"(case when contains({x}, ',') then split_part(lower({x}), ',', 1) when len(string_split({x}, ' ')) > 1 then (string_split(lower({x}), ' '))[-1] end)"


def giv(x: str) -> str:
    return f"replace(case when contains({x}, ',') then trim((string_split(lower({x}), ','))[-1]) else split_part(lower({x}), ' ', 1) end, '.', '')"


def skel(x: str) -> str:
    return f"translate(lower({x}), 'aeiou', '')"


def edit(a: str, b: str) -> str:
    most = f"greatest(length({a}), length({b}), 1)"
    return f"((({most} - levenshtein({a}, {b})) * 1000000) // {most})"


def acc(x: str) -> str:
    return f"split_part(lower({x}), '@', 1)"


def srv(x: str) -> str:
    return f"(string_split(lower({x}), '@'))[-1]"


def cmp_name(a: str, b: str) -> str:
    ga, gb, fa, fb = giv(a), giv(b), fam(a), fam(b)
    full, prefix, near = f"(length({ga}) > 1 and length({gb}) > 1)", f"(starts_with({ga}, {gb}) or starts_with({gb}, {ga}))", f"levenshtein({fa}, {fb}) <= 1"
    return f"""cast(case when {fa} is null or {fb} is null then case when {prefix} then 500000 else 0 end
      when {fa} = {fb} and {full} and {ga} = {gb} then 1000000 when {fa} = {fb} and {full} and {prefix} then 800000
      when {near} and {full} and {ga} = {gb} then 800000 when {fa} = {fb} and not {full} and {prefix} then 750000
      when {near} and not {full} and {prefix} then 700000 else ({edit(f"lower({a})", f"lower({b})")} * 6) // 10 end as bigint)"""


def cmp_email(a: str, b: str) -> str:
    return f"cast(case when lower({a}) = lower({b}) then 1000000 when {acc(a)} = {acc(b)} then 800000 else ({edit(acc(a), acc(b))} * 7) // 10 end as bigint)"


def cmp_name_email(a: str, b: str) -> str:
    g, f, c = giv(a), fam(a), acc(b)
    hf, hg = f"coalesce(contains({c}, {f}), false)", f"(contains({c}, {g}) and length({g}) > 1)"
    ini = f"(length({g}) = 1 and (starts_with({c}, {g}) or contains({c}, {f} || {g})))"
    return f"cast(case when {hf} and {hg} then 850000 when {hf} and {ini} then 750000 when {hf} or {hg} then 400000 else 0 end as bigint)"


def toks(x: str) -> str:
    return f"list_distinct(string_split(lower({x}), ' '))"


def jac(a: str, b: str) -> str:
    return f"((len(list_intersect({a}, {b})) * 1000000) // greatest(len(list_distinct(list_concat({a}, {b}))), 1))"


def cmp_title(a: str, b: str) -> str:
    ta, tb = toks(a), toks(b)
    inside = f"(least(len({ta}), len({tb})) >= 3 and len(list_intersect({ta}, {tb})) = least(len({ta}), len({tb})))"
    return f"cast(case when lower({a}) = lower({b}) then 1000000 when {inside} then 900000 else greatest({jac(ta, tb)}, {edit(f'lower({a})', f'lower({b})')}) end as bigint)"


def cmp_pages(a: str, b: str) -> str:
    return f"cast(case when {a} = {b} then 1000000 when split_part({a}, '-', 1) = split_part({b}, '-', 1) then 700000 else 0 end as bigint)"


def acronym(s: str, x: str) -> str:
    letters = f"lower(translate({s}, '0123456789', ''))"
    heads = f"array_to_string(list_transform(string_split(lower({x}), ' '), lambda w: substr(w, 1, 1)), '')"
    return f"(len(string_split({x}, ' ')) > 1 and not contains({s}, ' ') and length({letters}) > 1 and starts_with({heads}, {letters}))"


def cmp_venue(a: str, b: str) -> str:
    ta, tb = toks(a), toks(b)
    return f"""cast(case when lower({a}) = lower({b}) then 1000000 when len(list_intersect({ta}, {tb})) = least(len({ta}), len({tb})) then 800000
      when {acronym(a, b)} or {acronym(b, a)} then 600000 else ({edit(f"lower({a})", f"lower({b})")} * 5) // 10 end as bigint)"""


def _venue_keys(x: str) -> str:
    words = f"string_split(lower({x}), ' ')"
    heads = f"substr(array_to_string(list_transform({words}, lambda w: substr(w, 1, 1)), ''), 1, 3)"
    return f"list_distinct(['w:' || ({words})[-1], case when len({words}) > 1 then 'a:' || {heads} else 'a:' || substr(translate(lower({x}), '0123456789', ''), 1, 3) end])"


def _name_keys(x: str) -> str:
    return f"[case when {fam(x)} is null then '1:' || lower({x}) else 'f:' || substr({skel(fam(x))}, 1, 4) || substr({giv(x)}, 1, 1) end]"


def _email_keys(x: str) -> str:
    return f"list_distinct(list_transform(string_split({acc(x)}, '_'), lambda p: substr({skel('p')}, 1, 4)))"


def _account_keys(x: str) -> str:
    parts = f"string_split({acc(x)}, '_')"
    return f"list_distinct(list_concat(list_transform({parts}, lambda p: substr({skel('p')}, 1, 4)), list_transform({parts}, lambda p: substr({skel('p')}, 1, 2))))"


def _title_keys(x: str) -> str:
    w = f"string_split(lower({x}), ' ')"
    return f"list_distinct(list_transform(range(1, greatest(len({w}) - 1, 1) + 1), lambda i: array_to_string({w}[i:i+1], ' ')))"


KINDS = {
    "name": ("persons", "name", "name", _name_keys, None, cmp_name, "Person", 1),
    "email": ("persons", "email", "email", _email_keys, None, cmp_email, "Person", 2),
    "name_email": ("persons", "name", "email", lambda x: f"[substr({skel(fam(x))}, 1, 4)]", _account_keys, cmp_name_email, "Person", 3),
    "title": ("articles", "title", "title", _title_keys, None, cmp_title, "Article", 1),
    "pages": ("articles", "pages", "pages", lambda x: f"[split_part({x}, '-', 1)]", None, cmp_pages, "Article", 2),
    "venue": ("venues", "name", "name", _venue_keys, None, cmp_venue, "Venue", 1),
}


def pairs_cte(kind: str, threshold: int = 400_000) -> str:
    table, left, right, keys, keys_r, compare, _, _ = KINDS[kind]
    order = "where a <= b" if left == right else ""
    return f"""
a_{kind} as (select distinct ds, {left} a from {table} where {left} is not null), b_{kind} as (select distinct ds, {right} b from {table} where {right} is not null),
ka_{kind} as (select * from (select ds, a, unnest({keys("a")}) k from a_{kind}) where k is not null), kb_{kind} as (select * from (select ds, b, unnest({(keys_r or keys)("b")}) k from b_{kind}) where k is not null),
c_{kind} as (select distinct x.ds, a, b from ka_{kind} x join kb_{kind} y on x.ds = y.ds and x.k = y.k {order}),
p_{kind} as (select * from (select ds, a, b, {compare("a", "b")} sim from c_{kind}) where sim >= {threshold})"""


def lifted(kind: str) -> str:
    table, left, right, _, _, _, cls, slot = KINDS[kind]
    order = "and (p.a < p.b or x.ref_id < y.ref_id)" if left == right else ""
    return f"select '{cls}' cls, p.ds, least(x.ref_id, y.ref_id) lo, greatest(x.ref_id, y.ref_id) hi, {slot} slot, sim, '{kind}' kind from p_{kind} p join {table} x on x.ds = p.ds and x.{left} = p.a join {table} y on y.ds = p.ds and y.{right} = p.b where x.ref_id <> y.ref_id {order}"


def nodes_cte(level: int = 4) -> str:
    kinds = [k for k in KINDS if level > 1 or k != "name_email"]
    year = "cast(case when {a} = {b} then 1000000 when abs({a} - {b}) = 1 then 500000 else 0 end as bigint)"
    return f"""{WORLD}, {", ".join(pairs_cte(k) for k in kinds)},
evid as materialized ({" union all ".join(lifted(k) for k in kinds)}),
raw as (select cls, ds, lo, hi, max(case when slot = 1 then sim end) x1, max(case when slot = 2 then sim end) x2, max(case when slot = 3 then sim end) x3 from evid group by all),
facts as (select 'Person' cls, ref_id, name v1, email v2, null::bigint y, null::varchar loc from persons union all select 'Article', ref_id, title, pages, year, null from articles union all select 'Venue', ref_id, name, null, year, location from venues),
nodes as materialized (select r.cls, r.ds, lo, hi, x1,
    case when r.cls = 'Venue' then case when l.y is not null and h.y is not null then case when l.y = h.y then 1000000 else 0 end end else x2 end x2,
    case when r.cls = 'Person' then x3 when r.cls = 'Article' then case when l.y is not null and h.y is not null then {year.format(a="l.y", b="h.y")} end
      when l.loc is not null and h.loc is not null then case when l.loc = h.loc then 1000000 else 0 end end x3,
    l.v1 is not null and h.v1 is not null has1,
    case when r.cls = 'Venue' then l.y is not null and h.y is not null else l.v2 is not null and h.v2 is not null end has2,
    case when r.cls = 'Person' then (l.v1 is not null and h.v2 is not null) or (h.v1 is not null and l.v2 is not null)
      when r.cls = 'Article' then l.y is not null and h.y is not null else l.loc is not null and h.loc is not null end has3
  from raw r join facts l on l.cls = r.cls and l.ref_id = lo join facts h on h.cls = r.cls and h.ref_id = hi
  where r.cls <> 'Venue' or l.y is null or h.y is null or abs(l.y - h.y) <= 1)"""


WEIGHTED = "(case when has1 or has2 or has3 then ((case when has1 then 7 * coalesce(x1, 0) else 0 end) + (case when has2 then 2 * coalesce(x2, 0) else 0 end) + (case when has3 then coalesce(x3, 0) else 0 end)) // ((case when has1 then 7 else 0 end) + (case when has2 then 2 else 0 end) + (case when has3 then 1 else 0 end)) else 0 end)"


def rv(author: str = "null::bigint", venue: str = "null::bigint") -> str:
    n, e, c = "coalesce(x1, 0)", "coalesce(x2, 0)", "coalesce(x3, 0)"
    art = f"(case when x1 = 1000000 and x2 = 1000000 then 1000000 else {WEIGHTED} end)"
    assoc = f"(case when {author} is not null and {venue} is not null then ({author} + {venue}) // 2 else coalesce({author}, {venue}) end)"
    return f"""cast(case cls when 'Person' then greatest(case when {e} = 1000000 then 1000000 when has1 and has2 then greatest({n}, (6 * {n} + 4 * {e}) // 10)
      when has1 and x3 is not null then greatest({n}, ({n} + {c}) // 2) when has1 then {n} when has2 then {e} else {c} end, {c})
    when 'Article' then greatest({art}, case when {assoc} is not null then (8 * {art} + 2 * {assoc}) // 10 else {art} end)
    else case when has2 then {WEIGHTED} else ({WEIGHTED} * 8) // 10 end end as bigint)"""


def total(r: str, sb: str, wb: str) -> str:
    gate = f"{r} >= case when cls = 'Venue' then 100000 else 700000 end"
    return f"cast(least(1000000, {r} + case when {gate} then {sb} * case when cls = 'Venue' then 200000 else 100000 end + {wb} * 50000 else 0 end) as bigint)"


EDGES = """
authored as (select article, ref_id person from authors),
ap as (select distinct n.lo, n.hi, least(x.person, y.person) tl, greatest(x.person, y.person) th from nodes n join authored x on x.article = n.lo join authored y on y.article = n.hi where n.cls = 'Article'),
apk as (select ap.* from ap join nodes p on p.cls = 'Person' and p.lo = tl and p.hi = th where tl <> th union all select * from ap where tl = th),
vpk as (select n.lo, n.hi from nodes n join nodes v on v.cls = 'Venue' and v.lo = n.lo and v.hi = n.hi where n.cls = 'Article'),
cp as (select distinct n.lo, n.hi, least(x.contact, y.contact) tl, greatest(x.contact, y.contact) th from nodes n join contacts x on x.person = n.lo join contacts y on y.person = n.hi where n.cls = 'Person'),
cpk as (select cp.* from cp join nodes p on p.cls = 'Person' and p.lo = tl and p.hi = th where tl <> th union all select * from cp where tl = th),
edges as materialized (select 'Article' d_cls, lo d_lo, hi d_hi, 'Person' s_cls, tl s_lo, th s_hi, 'rv' dep from apk
  union all select 'Person', tl, th, 'Article', lo, hi, 'sb' from apk where tl <> th
  union all select 'Article', lo, hi, 'Venue', lo, hi, 'rv' from vpk union all select 'Venue', lo, hi, 'Article', lo, hi, 'sb' from vpk
  union all select 'Person', lo, hi, 'Person', tl, th, 'wb' from cpk where lo <> tl or hi <> th)"""

ROUND_1 = f"""
ev1 as (select d_cls cls, d_lo lo, d_hi hi, count(*) filter (dep = 'wb' and s_lo = s_hi) n_wb, max(case when dep = 'rv' and s_cls = 'Person' then case when s_lo = s_hi then 1000000 else 0 end end) author,
  max(case when dep = 'rv' and s_cls = 'Venue' then 0 end) venue from edges group by all),
s1a as (select n.*, coalesce(n_wb, 0) n_wb, {rv("author", "venue")} rv from nodes n left join ev1 using (cls, lo, hi)),
s1 as materialized (select *, {total("rv", "0", "n_wb")} sim from s1a)"""

ROUND_2 = f"""
ev2 as (select d_cls cls, d_lo lo, d_hi hi, count(*) filter (dep = 'sb' and s.sim >= 850000) n_sb, count(*) filter (dep = 'wb' and (s_lo = s_hi or s.sim >= 850000)) n_wb,
  max(case when dep = 'rv' and s_cls = 'Person' then case when s_lo = s_hi then 1000000 else s.sim end end) author,
  max(case when dep = 'rv' and s_cls = 'Venue' then s.sim end) venue from edges e left join s1 s on s.cls = e.s_cls and s.lo = e.s_lo and s.hi = e.s_hi group by all),
s2a as (select n.cls, n.ds, n.lo, n.hi, n.x1, n.x2, n.x3, n.has1, n.has2, n.has3, n.sim sim1, coalesce(e.n_sb, 0) n_sb, coalesce(e.n_wb, 0) n_wb, e.author, e.venue from s1 n left join ev2 e using (cls, lo, hi)),
s2b as (select *, {rv("author", "venue")} rv2 from s2a),
s2 as (select *, greatest(sim1, {total("rv2", "n_sb", "n_wb")}) sim2 from s2b)"""


def later_round(k: int) -> str:
    """Scores t{k} of all pairs after another round over the scores before; t1 is the first round."""
    old = f"t{k - 1}"
    return f"""
u{k} as (select d_cls cls, d_lo lo, d_hi hi, count(*) filter (dep = 'sb' and p.sim >= 850000) n_sb, count(*) filter (dep = 'wb' and (s_lo = s_hi or p.sim >= 850000)) n_wb,
  max(case when dep = 'rv' and s_cls = 'Person' then case when s_lo = s_hi then 1000000 else p.sim end end) author,
  max(case when dep = 'rv' and s_cls = 'Venue' then p.sim end) venue from edges e left join {old} p on p.cls = e.s_cls and p.lo = e.s_lo and p.hi = e.s_hi group by all),
v{k} as (select n.cls, n.ds, n.lo, n.hi, n.x1, n.x2, n.x3, n.has1, n.has2, n.has3, n.sim was, coalesce(e.n_sb, 0) n_sb, coalesce(e.n_wb, 0) n_wb, e.author, e.venue from {old} n left join u{k} e using (cls, lo, hi)),
w{k} as (select *, {rv("author", "venue")} real_ from v{k}),
t{k} as materialized (select cls, ds, lo, hi, x1, x2, x3, has1, has2, has3, greatest(was, {total("real_", "n_sb", "n_wb")}) sim from w{k})"""


def fixed_point(rounds: int = 12) -> str:
    """The last of ``rounds`` rounds as ``fixed``; a fixed point if fewer are enough."""
    return f"{ROUND_1}, t1 as (select cls, ds, lo, hi, x1, x2, x3, has1, has2, has3, sim from s1)," + ",".join(later_round(k) for k in range(2, rounds + 1)) + f", fixed as (select * from t{rounds})"


#: One pass by strata: venues and persons on their own evidence, articles on the scores of those.
ONE_PASS = "select cls, lo, hi from s1 where cls <> 'Article' and sim >= 850000 union all select cls, lo, hi from s2 where cls = 'Article' and sim2 >= 850000"


def closure(pairs: str, prefix: str = "") -> str:
    """Recursive closure of (cls, lo, hi) rows into clusters of all references in ``gold``."""
    return f"""
{prefix}m as ({pairs}),
{prefix}sym as (select cls, lo x, hi y from {prefix}m union select cls, hi, lo from {prefix}m),
{prefix}reach as (select cls, x, y from {prefix}sym union select r.cls, r.x, s.y from {prefix}reach r join {prefix}sym s on s.cls = r.cls and s.x = r.y),
{prefix}label as (select cls, x ref_id, least(x, min(y)) cluster_id from {prefix}reach group by cls, x),
{prefix}clusters as (select g.cls, g.ds, g.ref_id, coalesce(l.cluster_id, g.ref_id) cluster_id from gold g left join {prefix}label l using (cls, ref_id))"""


INDEP_PAIRS = f"select cls, lo, hi from (select cls, lo, hi, {rv()} rv from nodes) where rv >= 850000"


def accuracy(clusters: str, by: str) -> str:
    """Measures per group from (cluster, entity) cells."""
    return f"""
rows_ as (select c.cls, c.ds, c.ds[1] slice, c.ref_id, c.cluster_id, g.ent, g.source from {clusters} c join gold g using (cls, ds, ref_id)),
cell as (select {by}, cls c_, ds d_, cluster_id, ent, count(*) n from rows_ group by all),
block as (select {by}, c_, d_, cluster_id, sum(n) n, count(*) ents from cell group by all),
entity as (select {by}, c_, d_, ent, sum(n) n from cell group by all),
mixed as (select distinct {by}, c_, d_, ent from cell join (select {by}, c_, d_, cluster_id from block where ents > 1) using ({by}, c_, d_, cluster_id)),
m1 as (select {by}, sum(n * (n - 1) / 2) hit, sum(n) refs from cell group by {by}), m2 as (select {by}, sum(n * (n - 1) / 2) predicted, count(*) partitions from block group by {by}),
m3 as (select {by}, sum(n * (n - 1) / 2) actual, count(*) entities from entity group by {by}), m4 as (select {by}, count(*) fp from mixed group by {by}),
pr as (select {by}, refs::bigint refs, entities, partitions, coalesce(fp, 0) false_positive_entities, case when predicted > 0 then hit / predicted else 1.0 end p, case when actual > 0 then hit / actual else 1.0 end r
  from m1 join m2 using ({by}) join m3 using ({by}) left join m4 using ({by})),
measures as (select {by}, refs, entities, partitions, false_positive_entities, round(p, 6) "precision", round(r, 6) recall, round(case when p + r > 0 then 2 * p * r / (p + r) else 0 end, 6) f_measure from pr)"""
