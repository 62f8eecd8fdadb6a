"""The references of ``worlds`` on arrays: the same rows, made where a data set lies from the slim rows of its desktop."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from refweft.sources import worlds as W

WORDS, GIVEN, FAMILY_1, FAMILY_2, FAMILY_3 = (x.split(" ") for x in (W.TITLE_WORDS, W.GIVEN, W.FAMILY_1, W.FAMILY_2, W.FAMILY_3))
A, B, C, D = range(4)  # characters
NONE = np.iinfo(np.int64).min


def _numbers(x: np.ndarray, there: np.ndarray | None = None, kind=None) -> pa.Array:
    return pa.array(x, kind or pa.int64(), mask=None if there is None else ~there)


def _strings(write, there: np.ndarray | None, *parts: np.ndarray) -> pa.Array:
    """What ``write`` makes of each row's numbers, written once for equal ones; null where nothing is ``there``."""
    n = len(parts[0])
    if not n:
        return pa.array([], pa.string())
    code = np.zeros(n, np.int64)
    for p in parts:
        least = int(p.min())
        code = code * (int(p.max()) - least + 1) + (p - least)
    _, first, which = np.unique(code, return_index=True, return_inverse=True)
    made = pa.array([write(*x) for x in zip(*(p[first].tolist() for p in parts))], pa.string())
    return made.take(pa.array(which, mask=None if there is None else ~there))


def _cap(x: str) -> str:
    return x[:1].upper() + x[1:]


def _doubled(x: str) -> str:
    return x[:2] + x[1:2] + x[2:]


def _title(mixed: int, v: int) -> str:
    w = [WORDS[mixed // d % 32] for d in (1, 32, 1024, 32768)]
    cap = _cap(w[0])
    return " ".join((cap, *w[1:]) if v == 0 else w if v == 1 else (cap, w[1], w[2]) if v == 2 else (_doubled(cap), *w[1:]))


def _family(k: int) -> str:
    return FAMILY_1[k // 24 % 16] + FAMILY_2[k // 384 % 16] + FAMILY_3[k // 6144 % 8]


def _short_family(k: int) -> str:
    return FAMILY_1[k // 24 % 16] + FAMILY_2[k // 384 % 16][:1]


def _key(ent: np.ndarray, blk: np.ndarray, short: np.ndarray) -> np.ndarray:
    own = np.where(short & (ent % 10 == 9), ent - 1, ent)
    return own * 7 % W.DESK_PERSONS * 8 + blk // 4 % 8


def _written(k: int, short: int, renamed: int, variant: int) -> str:
    given, family = (GIVEN[k % 24][:3], _short_family(k)) if short else (GIVEN[k % 24], _family(k))
    family += "ova" if renamed else ""
    initial = given[:1]
    return (f"{given} {family}", f"{family}, {initial}.", f"{initial}. {family}", f"{given} {family[:1]}. {family}", f"{given} {_doubled(family)}", f"{family}, {given}")[variant]


def _shown(k: int, short: int, renamed: int, how: int) -> str:
    given = GIVEN[k % 24]
    if how == 1:
        return given[:3].lower()
    return f"{given[:3]} {_short_family(k)}" if short else f"{given} {_family(k)}" + ("ova" if renamed else "")


def _address(k: int, renamed: int, second: int, mark: int, five: int, seven: int) -> str:
    given, family, more = GIVEN[k % 24].lower(), _family(k).lower() + ("ova" if renamed else ""), "2" if mark else ""
    return f"{given}_{family}{more}@post{five}.example.net" if second else f"{family}{given}{more}@mail{seven}.example.org"


def _authors(ok, ln, pk, blk, char, oyear) -> tuple[np.ndarray, dict]:
    """Places of the lines, and columns, of author references."""
    many = W.DESK_PERSONS
    ents = np.stack([pk, (pk + 1 + ok % 3) % many, np.where(ok // 4 % 2 == 0, (pk + 5) % many, NONE)], axis=1)
    at, pos = np.nonzero(ents != NONE)
    ent, ok, ln, blk, char, oyear = ents[at, pos], ok[at], ln[at], blk[at], char[at], oyear[at]
    variant = (ok + 5 * ln + pos) % 6
    variant = np.where(char == B, np.where(variant < 3, 0, 5), variant)
    short = char == C
    renamed = (char == D) & (ent == 0) & (oyear >= 1999)
    article = ok * 8 + ln
    none = np.zeros(len(at), bool)
    return at, {
        "ref_id": _numbers(article * 4 + pos), "name": _strings(_written, None, _key(ent, blk, short), short.astype(np.int64), renamed.astype(np.int64), variant), "email": pa.nulls(len(at), pa.string()),
        "ent": _numbers(ent), "article": _numbers(article), "pos": _numbers(pos), "event_id": _numbers(article, none),
    }


def _mail(e, k, blk) -> tuple[np.ndarray, dict]:
    """Places of the messages, and columns, of sender and recipient references; without a user they have no name."""
    there = k != NONE
    k, char = np.where(there, k, 0), blk % 4
    owner = (char == D) & (k != 0) & (e // 2 % 2 == 0)
    other = np.where(owner, 0, (k + 1 + e // 12 % 3) % W.DESK_PERSONS)
    at, side = np.repeat(np.arange(len(e)), 2), np.tile(np.arange(2), len(e))
    ent = np.stack([k, other], axis=1).ravel()
    e, blk, char, there = e[at], blk[at], char[at], there[at]
    short = char == C
    key, how = _key(ent, blk, short), e % 3
    renamed = ((char == D) & (ent == 0) & (e % W.DESK_MESSAGES >= W.DESK_MESSAGES // 2)).astype(np.int64)
    second = ((e // 3 % 4 == 3) & (char != B)).astype(np.int64)
    mark = (short & (ent % 10 == 9)).astype(np.int64)
    none = np.zeros(len(at), bool)
    return at, {
        "ref_id": _numbers(10**12 + e * 2 + side), "name": _strings(_shown, there & (how > 0), key, short.astype(np.int64), renamed, how), "email": _strings(_address, there, key, renamed, second, mark, ent % 5, ent % 7),
        "ent": _numbers(ent, there), "article": _numbers(e, none), "pos": _numbers(side), "event_id": _numbers(e),
    }


def _articles(ok, ln, oyear, citations: bool) -> dict:
    pages = _strings(lambda first, more: f"{first}-{first + 5 + more}", ln % 3 != 0, ok % 400, ok % 17)
    dated = (ln % 4 != 0) & (oyear != NONE) & (not citations)
    return {"ref_id": _numbers(ok * 8 + ln), "title": _strings(_title, None, ok * 40503 % 1048576, (ok + ln) % 4), "pages": pages, "year": _numbers(oyear, dated, pa.int32()) if dated.any() else pa.nulls(len(ok), pa.int32()), "ent": _numbers(ok)}


def _venue(nk: int, how: int) -> str:
    topic = _cap(WORDS[nk])
    return (f"Intl Conf {topic} Series", f"Intl Conf {topic}", f"IC{topic[0]}{nk}")[how]


def _venues(ok, ln, nk, oyear, citations: bool, regions: list[tuple[int, str]]) -> tuple[np.ndarray, dict]:
    """Places of the lines, and columns, of venue references: those with a region."""
    if citations:
        nk = np.where((nk != NONE) & ((ok + ln) % 7 == 0), (nk + 1) % 25, nk)
    regions = sorted(regions, key=lambda x: x[0])
    keys, names = np.array([k for k, _ in regions], np.int64), pa.array([n for _, n in regions], pa.string())
    start = np.searchsorted(keys, nk)
    n = np.searchsorted(keys, nk, "right") - start
    at = np.repeat(np.arange(len(nk)), n)
    place = np.repeat(start, n) + np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n)
    ok, ln, nk, oyear = ok[at], ln[at], nk[at], oyear[at]
    known = oyear != NONE
    year = np.where(known, oyear, 0)
    return at, {
        "ref_id": _numbers(ok * 8 + ln), "name": _strings(_venue, None, nk, ln % 3), "year": _numbers(year, known & (ln % 5 != 0), pa.int32()), "location": names.take(pa.array(place, mask=ln % 2 == 0)),
        "ent": _numbers(nk * 10000 + year, known),
    }


def _lists(n: int, at: np.ndarray, columns: dict) -> pa.Array:
    """Rows of columns as a list for each of ``n`` data sets; ``at`` in ascending order."""
    ends = np.searchsorted(at, np.arange(n + 1)).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.StructArray.from_arrays(list(columns.values()), list(columns)))


def _flat(batch: pa.RecordBatch, name: str) -> tuple[np.ndarray, dict]:
    lists = batch.column(name)
    n = np.asarray(lists.value_lengths().fill_null(0))
    flat = lists.flatten()
    return np.repeat(np.arange(len(n)), n), {f.name: flat.field(i).cast(pa.int64()).fill_null(NONE).to_numpy(zero_copy_only=False) for i, f in enumerate(flat.type)}


def references(batch: pa.RecordBatch, classes: tuple[str, ...], citations: bool, regions: list[tuple[int, str]]) -> pa.RecordBatch:
    """ds, persons, articles and venues of a batch of desktops (``worlds.dealt_sets``); classes not asked for have no rows."""
    n, blk = batch.num_rows, batch.column("blk").to_numpy(zero_copy_only=False).astype(np.int64)
    d, x = _flat(batch, "lines")
    ok, ln, pk, nk, oyear = (x[c] for c in ("ok", "ln", "pk", "nk", "oyear"))
    char = np.zeros(len(d), np.int64) if citations else blk[d] % 4
    none = np.zeros(0, np.int64)
    authors_at, authors = _authors(*[v if "Person" in classes else none for v in (ok, ln, pk, blk[d], char, oyear)])
    at, persons = d[authors_at], authors
    if not citations:
        m, y = _flat(batch, "messages")
        mail_at, mail = _mail(*[v if "Person" in classes else none for v in (y["event_id"], y["k"], blk[m])])
        at = np.concatenate([at, m[mail_at]])
        order = np.argsort(at, kind="stable")
        at, persons = at[order], {c: pa.concat_arrays([authors[c], mail[c]]).take(pa.array(order)) for c in authors}
    own = d if "Article" in classes else none
    articles = _articles(*[v[: len(own)] for v in (ok, ln, oyear)], citations)
    venue_at, venues = _venues(*[v if "Venue" in classes else none for v in (ok, ln, nk, oyear)], citations, regions)
    letters = ["A"] * n if citations else [W.SLICES.split(" ")[i % 4] for i in blk.tolist()]
    return pa.RecordBatch.from_pydict({"ds": [f"{x}{b}" for x, b in zip(letters, blk.tolist())], "persons": _lists(n, at, persons), "articles": _lists(n, own, articles), "venues": _lists(n, d[venue_at], venues)})
