"""The method one pair at a time, by a queue, in plain Python on collected rows: what the rounds are held against."""

from collections import defaultdict, deque

ONE = 1_000_000
GATE, BETA, GAMMA, MERGE = {"Venue": 100_000}, {"Venue": 200_000}, 50_000, 850_000


def weighted(n):
    parts = [(w, n[x] or 0) for w, x, has in ((7, "x1", "has1"), (2, "x2", "has2"), (1, "x3", "has3")) if n[has]]
    return sum(w * x for w, x in parts) // sum(w for w, _ in parts) if parts else 0


def real(n, author, venue):
    name, mail, cross = (n[x] or 0 for x in ("x1", "x2", "x3"))
    if n["cls"] == "Venue":
        return weighted(n) if n["has2"] else weighted(n) * 8 // 10
    if n["cls"] == "Article":
        own = ONE if n["x1"] == n["x2"] == ONE else weighted(n)
        around = [x for x in (author, venue) if x is not None]
        return max(own, (8 * own + 2 * (sum(around) // len(around))) // 10) if around else own
    if mail == ONE:
        return ONE
    if n["has1"] and n["has2"]:
        own = max(name, (6 * name + 4 * mail) // 10)
    elif n["has1"]:
        own = max(name, (name + cross) // 2) if n["x3"] is not None else name
    else:
        own = mail if n["has2"] else cross
    return max(own, cross)


class Queue:
    """Scores to the fixed point; ``typed`` wakes by the kind of neighbour, else all are woken by any rise."""

    def __init__(self, nodes, edges, banned=(), typed=True):
        self.nodes = {(n["cls"], n["lo"], n["hi"]): n for n in nodes}
        self.banned = set(banned)
        self.sim = dict.fromkeys(self.nodes, 0)
        self.sources, self.targets = defaultdict(list), defaultdict(list)
        for e in edges:
            s, d = (e["s_cls"], e["s_lo"], e["s_hi"]), (e["d_cls"], e["d_lo"], e["d_hi"])
            self.sources[d].append((s, e["dep"]))
            self.targets[s].append((d, e["dep"]))
        self.typed = typed

    def score(self, k):
        author = venue = None
        strong = weak = 0
        for s, dep in self.sources[k]:
            same = s[1] == s[2]
            sim = ONE if same else self.sim.get(s)
            merged = same or (s in self.sim and s not in self.banned and self.sim[s] >= MERGE)
            if dep == "rv" and sim is not None:
                author, venue = (max(author or 0, sim), venue) if s[0] == "Person" else (author, max(venue or 0, sim))
            strong += dep == "sb" and merged
            weak += dep == "wb" and merged
        rv = real(self.nodes[k], author, venue)
        if rv >= GATE.get(k[0], 700_000):
            rv += strong * BETA.get(k[0], 100_000) + weak * GAMMA
        return min(ONE, rv)

    def run(self):
        order = deque(sorted((k for k in self.nodes if k not in self.banned), key=lambda k: (("Venue", "Person", "Article").index(k[0]), k)))
        waiting = set(order)
        while order:
            k = order.popleft()
            waiting.discard(k)
            old, new = self.sim[k], max(self.sim[k], self.score(k))
            self.sim[k] = new
            merges = old < MERGE <= new
            for d, dep in self.targets[k]:
                if d in waiting or d in self.banned or d not in self.sim or self.sim[d] >= ONE:
                    continue
                if (new > old if dep == "rv" else merges) or (not self.typed and new > old):
                    (order.appendleft if dep == "sb" else order.append)(d)
                    waiting.add(d)
        return self.merged()

    def merged(self):
        return {k for k, s in self.sim.items() if s >= MERGE and k not in self.banned}

    def cut(self):
        """Merged pairs after the weaker side of each wedge under a non-merge pair is cut, where the stronger is merged."""
        near = defaultdict(dict)
        for (cls, lo, hi), s in self.sim.items():
            if (cls, lo, hi) not in self.banned:
                near[cls, lo][hi] = near[cls, hi][lo] = s
        gone = set()
        for cls, a, b in self.banned:
            for r in near[cls, a].keys() & near[cls, b].keys():
                x, y = near[cls, a][r], near[cls, b][r]
                wins, loser = (x, b) if x > y or (x == y and a < b) else (y, a)
                if wins >= MERGE:
                    gone.add((cls, min(loser, r), max(loser, r)))
        return self.merged() - gone


def closed(refs, pairs):
    """Least member of each reference's block; refs and pairs as (cls, ref) and (cls, lo, hi)."""
    up = {r: r for r in refs}

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for cls, lo, hi in pairs:
        a, b = find((cls, lo)), find((cls, hi))
        up[max(a, b)] = min(a, b)
    return {r: find(r)[1] for r in refs}
