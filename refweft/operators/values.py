"""Value pairs of ``graph.value_pairs`` on arrays: the same keys, comparators and thresholds, a few data sets at a time.

Values are codes of a list of strings in ascending order.  Each distinct string is
taken apart once; values of a data set meet on their keys, and the comparators of
``functions.comparators`` judge whole arrays of pairs.  An edit distance is
worked out only if lengths and letters leave the threshold within reach.
"""

from __future__ import annotations

from functools import cached_property

import numpy as np

from refweft.config import ONE, ReconConfig

#: (slot, left attribute, right attribute, evidence type) by class
KINDS = {
    "Person": ((1, "name", "name", "name"), (2, "email", "email", "email"), (3, "name", "email", "name_email")),
    "Article": ((1, "title", "title", "title"), (2, "pages", "pages", "pages")),
    "Venue": ((1, "name", "name", "venue_name"),),
}
#: Cells of a table that may be held at once.
CELLS = 1 << 22
_NO_VOWELS = str.maketrans("", "", "aeiou")
_NO_DIGITS = str.maketrans("", "", "0123456789")


def skeleton(x: str) -> str:
    return x.lower().translate(_NO_VOWELS)


def family(x: str) -> str | None:
    x = x.lower()
    if "," in x:
        return x.split(",", 1)[0]
    words = x.split(" ")
    return words[-1] if len(words) > 1 else None


def given(x: str) -> str:
    x = x.lower()
    return (x.rsplit(",", 1)[1].strip(" ") if "," in x else x.split(" ", 1)[0]).replace(".", "")


def account(x: str) -> str:
    return x.lower().split("@", 1)[0]


def ratio(num: np.ndarray, den: np.ndarray) -> np.ndarray:
    return num * ONE // den


class Spelt:
    """Distinct strings by number: -1 for none."""

    def __init__(self, found: list):
        number: dict = {}
        self.of = np.array([-1 if x is None else number.setdefault(x, len(number)) for x in found], np.int64)
        self.texts = list(number)

    @cached_property
    def length(self) -> np.ndarray:
        return np.array([len(x) for x in self.texts] + [0], np.int64)

    @cached_property
    def points(self) -> tuple[np.ndarray, np.ndarray]:
        """Code points of all strings on end, and where each string starts."""
        whole = np.frombuffer("".join(self.texts).encode("utf-32-le", "surrogatepass"), np.uint32)
        return whole, np.cumsum(self.length) - self.length

    @cached_property
    def letters(self) -> np.ndarray:
        """Of each string a bit for the letters in it; unlike letters may share a bit."""
        whole, _ = self.points
        out = np.zeros(len(self.texts) + 1, np.uint64)
        np.bitwise_or.at(out, np.repeat(np.arange(len(out)), self.length), np.uint64(1) << (whole & 63).astype(np.uint64))
        return out

    def matrix(self, which: np.ndarray) -> np.ndarray:
        """Code points of some strings, a row each; 0 past the end."""
        whole, start = self.points
        n = self.length[which]
        out = np.zeros((len(which), int(n.max(initial=0))), np.uint32)
        row = np.repeat(np.arange(len(which)), n)
        at = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        out[row, at] = whole[start[which][row] + at]
        return out

    def one_starts_other(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        t = self.texts
        pairs, which = np.unique(a * len(t) + b, return_inverse=True)
        a, b = (x.tolist() for x in np.divmod(pairs, max(len(t), 1)))
        return np.array([t[x].startswith(t[y]) or t[y].startswith(t[x]) for x, y in zip(a, b)], bool)[which]

    def least_edits(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """No more than the edit distance: what lengths and letters tell of it."""
        m, n = self.letters[a], self.letters[b]
        one_sided = np.maximum(np.bitwise_count(m & ~n), np.bitwise_count(n & ~m)).astype(np.int64)
        return np.maximum(np.abs(self.length[a] - self.length[b]), one_sided)

    def edits(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Edit distances."""
        if not len(a):
            return np.zeros(0, np.int64)
        swap = self.length[a] > self.length[b]  # the shorter one is the pattern
        a, b = np.where(swap, b, a), np.where(swap, a, b)
        out = np.empty(len(a), np.int64)
        short = self.length[a] <= 64
        for of, at in ((self._edits_by_bits, np.flatnonzero(short)), (self._edits_by_rows, np.flatnonzero(~short))):
            if len(at):
                at = at[np.argsort(-self.length[b[at]], kind="stable")]  # texts that end leave from behind
                out[at] = of(a[at], b[at])
        return out

    def _edits_by_bits(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Columns of the table as differences, a bit a row; texts in descending length."""
        used, a_ = np.unique(a, return_inverse=True)
        texts, b_ = np.unique(b, return_inverse=True)
        pattern, text = self.matrix(used), self.matrix(texts)
        letters = np.unique(pattern)
        if len(a) > 1 and len(used) * (len(letters) + 1) + text.size > CELLS:
            half = len(a) // 2
            return np.concatenate([self._edits_by_bits(a[:half], b[:half]), self._edits_by_bits(a[half:], b[half:])])
        m, n = self.length[used], self.length[b]
        where = np.zeros((len(used), len(letters) + 1), np.uint64)  # the last letter stands for all that no pattern has
        code, rows = np.searchsorted(letters, pattern), np.arange(len(used))
        for j in range(pattern.shape[1]):
            on = rows[m > j]
            where[on, code[on, j]] |= np.uint64(1 << j)
        at = np.minimum(np.searchsorted(letters, text), len(letters) - 1) if len(letters) else np.zeros(text.shape, np.int64)
        at = np.where(letters[at] == text, at, len(letters)) if len(letters) else at
        where, width = where.ravel(), len(letters) + 1
        text, first = np.ascontiguousarray(at.T), a_ * width
        one = np.uint64(1)
        last = one << np.maximum(m - 1, 0).astype(np.uint64)[a_]
        up, down, score = np.full(len(a), ~np.uint64(0)), np.zeros(len(a), np.uint64), m[a_].copy()
        ends = np.searchsorted(-n, -np.arange(int(n[0])), "left")  # texts longer than j
        for j in range(int(n[0])):
            k = ends[j]
            p, q, s = up[:k], down[:k], last[:k]
            eq = where[first[:k] + text[j][b_[:k]]]
            xv = eq | q
            xh = (((eq & p) + p) ^ p) | eq
            ph = q | ~(xh | p)
            mh = p & xh
            score[:k] += ((ph & s) != 0).astype(np.int64) - ((mh & s) != 0)
            ph = (ph << one) | one
            up[:k] = (mh << one) | ~(xv | ph)
            down[:k] = ph & xv
        return np.where(m[a_] == 0, n, score)

    def _edits_by_rows(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """For long patterns: the table a row at a time."""
        if len(a) > 1 and len(a) * int(self.length[a].max() + self.length[b].max()) > CELLS:
            half = len(a) // 2
            return np.concatenate([self._edits_by_rows(a[:half], b[:half]), self._edits_by_rows(a[half:], b[half:])])
        pattern, text, n = self.matrix(a), self.matrix(b), self.length[b]
        step = np.arange(pattern.shape[1] + 1)
        row, rows = np.tile(step, (len(a), 1)), np.arange(len(a))
        out = self.length[a].copy()  # of empty texts
        for j in range(text.shape[1]):
            new = row + 1
            new[:, 1:] = np.minimum(new[:, 1:], row[:, :-1] + (pattern != text[:, j : j + 1]))
            row = np.minimum.accumulate(new - step, axis=1) + step
            done = rows[n == j + 1]
            out[done] = row[done, self.length[a][done]]
        return out

    def reaching(self, a: np.ndarray, b: np.ndarray, least: int, share: int = 10) -> np.ndarray:
        """Tenths ``share`` of the edit ratio, or -1 where that stays below ``least`` anyhow."""
        most = np.maximum(np.maximum(self.length[a], self.length[b]), 1)
        out = np.full(len(a), -1)
        at = np.flatnonzero(ratio(most - self.least_edits(a, b), most) * share // 10 >= least)
        out[at] = ratio(most[at] - self.edits(a[at], b[at]), most[at]) * share // 10
        return out


class Words:
    """Sets of words."""

    def __init__(self, words: list[list[str]]):
        self.sets = [frozenset(x) for x in words]
        self.size = np.array([len(x) for x in self.sets], np.int64)

    def shared(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        s = self.sets
        return np.array([len(s[x] & s[y]) for x, y in zip(a.tolist(), b.tolist())], np.int64)


class Names:
    def __init__(self, texts: list[str]):
        self.whole, self.given, self.family = Spelt([x.lower() for x in texts]), Spelt([given(x) for x in texts]), Spelt([family(x) for x in texts])

    @cached_property
    def _families(self) -> list[str]:
        """First consonants of each family name."""
        return [skeleton(f)[:4] for f in self.family.texts]

    def keys(self) -> list[list[str]]:
        """First consonants of the family with the initial; names of one word meet by that word."""
        heads, initials, whole = self._families, [g[:1] for g in self.given.texts], self.whole.texts
        return [["1:" + whole[w] if f < 0 else "f:" + heads[f] + initials[g]] for w, g, f in zip(self.whole.of.tolist(), self.given.of.tolist(), self.family.of.tolist())]

    def account_keys(self) -> list[list[str]]:
        return [[] if f < 0 else [self._families[f]] for f in self.family.of.tolist()]


def match_names(p: Names, a: np.ndarray, b: np.ndarray, least: int) -> np.ndarray:
    ga, gb, fa, fb = p.given.of[a], p.given.of[b], p.family.of[a], p.family.of[b]
    full = (p.given.length[ga] > 1) & (p.given.length[gb] > 1)
    prefix = p.given.one_starts_other(ga, gb)
    alone, same = (fa < 0) | (fb < 0), ga == gb
    near = ~alone & (fa == fb)
    slip = np.flatnonzero(~alone & ~near & np.where(full, same, prefix))
    slip = slip[p.family.least_edits(fa[slip], fb[slip]) <= 1]
    near[slip] = p.family.edits(fa[slip], fb[slip]) <= 1
    equal = ~alone & (fa == fb)
    out = np.select(
        [alone, equal & full & same, equal & full & prefix, near & full & same, equal & ~full & prefix, near & ~full & prefix],
        [np.where(prefix, 500_000, 0), ONE, 800_000, 800_000, 750_000, 700_000], -1,
    )
    rest = np.flatnonzero(out < 0)
    out[rest] = p.whole.reaching(p.whole.of[a[rest]], p.whole.of[b[rest]], least, 6)
    return out


class Emails:
    def __init__(self, texts: list[str]):
        self.whole, self.account = Spelt([x.lower() for x in texts]), Spelt([account(x) for x in texts])

    @cached_property
    def _heads(self) -> list[list[str]]:
        return [[skeleton(p)[:4] for p in x.split("_")] for x in self.account.texts]

    def keys(self) -> list[list[str]]:
        """First four consonants of each part of the account."""
        return [self._heads[x] for x in self.account.of.tolist()]

    def name_keys(self) -> list[list[str]]:
        """Those, and the first two, which is all that a short family has."""
        of = [x + [p[:2] for p in x] for x in self._heads]
        return [of[x] for x in self.account.of.tolist()]


def match_emails(p: Emails, a: np.ndarray, b: np.ndarray, least: int) -> np.ndarray:
    x, y = p.account.of[a], p.account.of[b]
    out = np.select([p.whole.of[a] == p.whole.of[b], x == y], [ONE, 800_000], -1)
    rest = np.flatnonzero(out < 0)
    out[rest] = p.account.reaching(x[rest], y[rest], least, 7)
    return out


def match_name_email(p: Names, q: Emails, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    g, f, acc = p.given.of[a], p.family.of[a], q.account.of[b]
    gs, fs, accs = p.given.texts, p.family.texts, q.account.texts
    gl, fl, al = g.tolist(), f.tolist(), acc.tolist()
    has_family = np.array([y >= 0 and fs[y] in accs[z] for y, z in zip(fl, al)], bool)
    one = p.given.length[g] == 1
    has_given = ~one & (p.given.length[g] > 0) & np.array([gs[x] in accs[z] for x, z in zip(gl, al)], bool)
    initial = np.zeros(len(a), bool)
    for i in np.flatnonzero(one & has_family).tolist():
        t, x = accs[al[i]], gs[gl[i]]
        initial[i] = t.startswith(x) or fs[fl[i]] + x in t
    return np.select([has_family & has_given, has_family & initial, has_family | has_given], [850_000, 750_000, 400_000], 0)


class Titles:
    def __init__(self, texts: list[str]):
        lower = [x.lower() for x in texts]
        words = [x.split(" ") for x in lower]
        self.whole, self.words = Spelt(lower), Words(words)
        self._words = words

    def keys(self) -> list[list[str]]:
        """Neighbouring word pairs."""
        return [[f"{x} {y}" for x, y in zip(w, w[1:])] if len(w) > 1 else w for w in self._words]


def match_titles(p: Titles, a: np.ndarray, b: np.ndarray, least: int) -> np.ndarray:
    shared, na, nb = p.words.shared(a, b), p.words.size[a], p.words.size[b]
    short, x, y = np.minimum(na, nb), p.whole.of[a], p.whole.of[b]
    out = np.select([x == y, (short >= 3) & (shared == short)], [ONE, 900_000], -1)
    rest = np.flatnonzero(out < 0)
    overlap = ratio(shared[rest], np.maximum(na[rest] + nb[rest] - shared[rest], 1))
    out[rest] = np.maximum(overlap, p.whole.reaching(x[rest], y[rest], least))
    return out


class Pages:
    def __init__(self, texts: list[str]):
        self.first = Spelt([x.split("-", 1)[0] for x in texts])

    def keys(self) -> list[list[str]]:
        return [[self.first.texts[x]] for x in self.first.of.tolist()]


def match_pages(p: Pages, a: np.ndarray, b: np.ndarray, least: int) -> np.ndarray:
    return np.where(a == b, ONE, np.where(p.first.of[a] == p.first.of[b], 700_000, 0))


class Venues:
    def __init__(self, texts: list[str]):
        words = [x.lower().split(" ") for x in texts]
        self.whole, self.words = Spelt([x.lower() for x in texts]), Words(words)
        self.many = [len(w) > 1 for w in words]
        self.short = [letters if " " not in x and len(letters := x.translate(_NO_DIGITS).lower()) > 1 else None for x in texts]
        self.heads = ["".join(w[:1] for w in ws) for ws in words]
        self._keys = [["w:" + w[-1], "a:" + (heads if many else x.lower().translate(_NO_DIGITS))[:3]] for x, w, heads, many in zip(texts, words, self.heads, self.many)]

    def keys(self) -> list[list[str]]:
        """Last word, and the first three initials (an acronym: its first three letters)."""
        return self._keys


def match_venues(p: Venues, a: np.ndarray, b: np.ndarray, least: int) -> np.ndarray:
    def acronym(x: int, y: int) -> bool:
        return p.short[x] is not None and p.many[y] and p.heads[y].startswith(p.short[x])

    inside = p.words.shared(a, b) == np.minimum(p.words.size[a], p.words.size[b])
    out = np.select([p.whole.of[a] == p.whole.of[b], inside], [ONE, 800_000], -1)
    rest = np.flatnonzero(out < 0)
    out[rest] = np.where(np.array([acronym(x, y) or acronym(y, x) for x, y in zip(a[rest].tolist(), b[rest].tolist())], bool), 600_000, -1)
    rest = rest[out[rest] < 0]
    out[rest] = p.whole.reaching(p.whole.of[a[rest]], p.whole.of[b[rest]], least, 5)
    return out


PARTS = {"name": Names, "email": Emails, "title": Titles, "pages": Pages, "venue_name": Venues}
MATCH = {"name": match_names, "email": match_emails, "title": match_titles, "pages": match_pages, "venue_name": match_venues}


def _values(d: np.ndarray, codes: np.ndarray, many: int) -> np.ndarray:
    """``d * many + code`` of the distinct values of each data set."""
    return np.unique((d * many + codes)[codes >= 0])


def _keyed(values: np.ndarray, many: int, local: np.ndarray, lists: list[list[str]], number: dict) -> tuple[np.ndarray, np.ndarray]:
    """Data set and key in one, and value, a row for each key of a value (``lists``, by ``local`` place of its string), in ascending order."""
    size = np.array([len(x) for x in lists], np.int64)
    flat = np.array([number.setdefault(k, len(number)) for x in lists for k in x], np.int64)
    start, place = np.cumsum(size) - size, local[values % many]
    n = size[place]
    at = np.repeat(start[place], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    value = np.repeat(values, n)
    met = (value // many << 32) + flat[at]
    order = np.argsort(met, kind="stable")  # values ascend already
    met, value = met[order], value[order]
    if size.max(initial=0) > 1:  # a value may have a key twice
        new = np.ones(len(met), bool)
        new[1:] = (met[1:] != met[:-1]) | (value[1:] != value[:-1])
        met, value = met[new], value[new]
    return met, value


def value_pairs(cls: str, cols: dict, texts: list[str], cfg: ReconConfig, levels: dict[str, int]) -> dict[str, np.ndarray]:
    """d, slot, a, b, sim of the value pairs of a class; ``texts`` in ascending order."""
    if cfg.insert_threshold < 0:
        raise ValueError("values below every threshold are not worked out here")
    many, out, parts = len(texts) + 1, [], {}
    for slot, left, right, kind in KINDS[cls]:
        if cls not in cfg.classes or levels[kind] > cfg.evidence:
            continue
        number, sides = {}, []
        for attr in (left, right) if left != right else (left,):
            values = _values(cols["d"], cols[attr], many)
            if attr not in parts:
                used, local = np.unique(values % many), np.full(many, -1)
                local[used] = np.arange(len(used))
                parts[attr] = local, PARTS[kind if left == right else attr]([texts[c] for c in used.tolist()])
            local, p = parts[attr]
            lists = p.keys() if left == right else p.account_keys() if attr == left else p.name_keys()
            sides.append(_keyed(values, many, local, lists, number))
        met, value = sides[0]
        if left == right:
            n = np.searchsorted(met, met, "right") - np.arange(len(met))  # with itself and those after it
            i = np.repeat(np.arange(len(met)), n)
            j = i + np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n)
            a, b = value[i], value[j]
        else:
            other, right_value = sides[1]
            start = np.searchsorted(other, met)
            n = np.searchsorted(other, met, "right") - start
            i = np.repeat(np.arange(len(met)), n)
            a, b = value[i], right_value[np.repeat(start, n) + np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n)]
        d, a, b = a // many, a % many, b % many
        if kind not in ("name", "pages"):  # values with several keys may meet under more than one
            code = np.unique((d * many + a) * many + b)
            d, a, b = code // many // many, code // many % many, code % many
        if left == right:
            local, p = parts[left]
            sim = MATCH[kind](p, local[a], local[b], cfg.insert_threshold)
        else:
            (la, p), (lb, q) = parts[left], parts[right]
            sim = match_name_email(p, q, la[a], lb[b])
        keep = sim >= cfg.insert_threshold
        out.append((d[keep], np.full(keep.sum(), slot), a[keep], b[keep], sim[keep]))
    if not out:
        return {x: np.zeros(0, np.int64) for x in ("d", "slot", "a", "b", "sim")}
    return dict(zip(("d", "slot", "a", "b", "sim"), (np.concatenate(x) for x in zip(*out))))
