"""Plain Python versions of the methods, for micro fixtures."""

from __future__ import annotations

import statistics
from collections import defaultdict


def components(pairs):
    parent = {}

    def find(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in pairs:
        if a != b:
            a, b = find(a), find(b)
            parent[max(a, b)] = min(a, b)
    return {x: find(x) for x in parent}


def merged(triples, equality="equals"):
    """The set of triples after merging; triples are (s, p, o, o_kind)."""
    rep = components([(s, o) for s, p, o, k in triples if p == equality and k != "literal"])
    return {
        (rep.get(s, s), p, o if k == "literal" else rep.get(o, o), k) for s, p, o, k in triples if p != equality
    }


def counts(triples):
    """(type, p, entity) → number of distinct values."""
    types = defaultdict(set)
    for s, p, o, _ in triples:
        if p == "type":
            types[s].add(o)
    out = defaultdict(set)
    for s, p, o, k in triples:
        if p != "type":
            for t in types[s]:
                out[t, p, s].add((o, k))
    return {key: len(v) for key, v in out.items()}


def quantile(values, q):
    v = sorted(values)
    at = (len(v) - 1) * q
    low = int(at)
    high = min(low + 1, len(v) - 1)
    return v[low] + (v[high] - v[low]) * (at - low)


def interval(values, rule, t=3.0, c=1.5):
    if rule == "esd":
        m, sd = statistics.fmean(values), statistics.pstdev(values)
        return m - t * sd, m + t * sd
    if rule == "hampel":
        m = statistics.median(values)
        mad = statistics.median(abs(v - m) for v in values)
        return m - t * mad, m + t * mad
    q1, q3 = quantile(values, 0.25), quantile(values, 0.75)
    return q1 - c * (q3 - q1), q3 + c * (q3 - q1)


def bounds(values, rule):
    lo, hi = interval(values, rule)
    kept = [v for v in values if lo <= v <= hi]
    return (min(kept), max(kept)) if kept else (None, None)
