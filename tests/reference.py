"""An independent engine on dictionaries, for tests: one process, every message kept whole, every vote made anew."""

from __future__ import annotations

import math
from collections import defaultdict


def norm(p):
    total = sum(p.values())
    return {k: v / total for k, v in p.items()}


def expand(evidence, model, sign):
    out = defaultdict(float)
    for v, p in evidence.items():
        for d, q in model.items():
            out[v + sign * d] += p * q
    return dict(out)


def islands(p):
    bins = sorted(k for k, v in p.items() if v > 1e-12)
    parts, run = [], []
    for b in bins:
        if run and b != run[-1] + 1:
            parts.append(run)
            run = []
        run.append(b)
    return parts + ([run] if run else [])


def moments(p):
    m = sum(k * v for k, v in p.items())
    return m, sum((k - m) ** 2 * v for k, v in p.items())


def best(p):
    def rank(run):
        part = {b: p[b] for b in run}
        return -round(sum(part.values()), 9), round(moments(norm(part))[1], 6), run[0]

    return {b: p[b] for b in min(islands(p), key=rank)}


def cut(p, level=0.99):
    if len(p) == 1:
        return p
    total, lo, hi, tail = 0.0, None, None, round((1 - level) / 2, 9)
    for b in sorted(p):
        total += p[b]
        if lo is None and round(total, 9) >= tail:
            lo = b
        if hi is None and round(total, 9) >= round(1 - tail, 9):
            hi = b
    return norm({b: v for b, v in p.items() if lo <= b <= hi})


def js(p, q):
    def part(a, b):
        return sum(v * math.log2(v / ((v + b.get(k, 0)) / 2)) for k, v in a.items() if v > 0)

    return (part(p, q) + part(q, p)) / 2


class Reference:
    """known: {variable: value or None}; links: (src, dst, edge, sign); models: {edge: {difference: mass}}."""

    def __init__(self, known, links, models, threshold=0.05, clean=True):
        self.known, self.links, self.models, self.threshold, self.clean = known, links, models, threshold, clean
        self.current = {v: None if x is None else {x: 1.0} for v, x in known.items()}
        self.suspect = dict.fromkeys(known, False)
        self.inbox = defaultdict(dict)
        self.fresh = [(s, d, e, g, {known[s]: 1.0}) for s, d, e, g in links if known[s] is not None]

    def combine(self, messages):
        if not messages:
            return None, None
        total = defaultdict(float)
        for p in messages:
            for k, v in p.items():
                total[k] += v / len(messages)
        region = best(norm(total))
        return region, cut(norm(region))

    def judge(self, v, found):
        known, suspect, current = self.known[v], self.suspect[v], self.current[v]
        if found is None:
            return current, suspect, False
        if known is None:
            moved = current is None or js(current, found) > self.threshold
            return (found if moved else current), False, moved
        if not self.clean:
            return current, False, False
        fits = min(found) <= known <= max(found)
        if not suspect:
            return (current, False, False) if fits else (found, True, True)
        if fits:
            return {known: 1.0}, False, True
        moved = js(current, found) > self.threshold
        return (found if moved else current), True, moved

    def step(self):
        touched = set()
        for s, d, e, g, evidence in self.fresh:
            touched.add(d)
            self.inbox[d].pop((s, e, g), None)
            if evidence is not None:
                self.inbox[d][s, e, g] = expand(evidence, self.models[e], g)
        changed, fresh = [], []
        for v in touched:
            region, found = self.combine(list(self.inbox[v].values()))
            self.current[v], self.suspect[v], moved = self.judge(v, found)
            if moved:
                changed.append((v, region))
        for v, region in changed:
            for s, d, e, g in self.links:
                if s == v:
                    fresh.append((s, d, e, g, self.say(v, region, d)))
        self.fresh = fresh
        return len(changed)

    def say(self, v, region, to):
        if self.known[v] is not None and not self.suspect[v]:
            return {self.known[v]: 1.0}
        left = [p for (s, _, _), p in self.inbox[v].items() if s != to and any(b in region for b, m in p.items() if m > 0)]
        if len(left) == len(self.inbox[v]):
            return self.current[v]
        return None if not left else self.judge(v, self.combine(left)[1])[0]
