"""Plain Python versions of the methods, for comparison."""

from __future__ import annotations

import random
from collections import OrderedDict


def heats(pairs, a, initial=1.0):
    pairs = set(pairs)
    if not pairs:
        return {}
    begin, end = min(s for _, s in pairs), max(s for _, s in pairs)
    out = {}
    for r, s in pairs:
        out[r] = out.get(r, initial * (1 - a) ** (end - begin + 1)) + a * (1 - a) ** (end - s)
    return out


def recurrence(pairs, a, initial=1.0):
    """The step recurrence, slice after slice."""
    pairs = set(pairs)
    begin, end = min(s for _, s in pairs), max(s for _, s in pairs)
    out = {}
    for r in {r for r, _ in pairs}:
        e = initial
        for t in range(begin, end + 1):
            e = a * ((r, t) in pairs) + (1 - a) * e
        out[r] = e
    return out


def hot(pairs, k, a):
    h = heats(pairs, a)
    return sorted(sorted(h), key=lambda r: -round(h[r], 12))[:k]


def skewed_log(seed, records=30, slices=100, per=4):
    rng = random.Random(seed)
    ids = list(range(records))
    weights = [1 / (i + 1) for i in ids]
    return [(r, t) for t in range(slices) for r in rng.choices(ids, weights, k=per)]


def lru_hits(accesses, capacity):
    held, hits = OrderedDict(), 0
    for r in accesses:
        if r in held:
            hits += 1
            held.move_to_end(r)
        else:
            if len(held) >= capacity:
                held.popitem(last=False)
            held[r] = True
    return hits


def lru_k_hits(accesses, capacity, k):
    """Victim by a full search of the residents."""
    times, held, hits = {}, set(), 0
    for now, r in enumerate(accesses, 1):
        if r in held:
            hits += 1
        else:
            if len(held) >= capacity:
                key = lambda x: (1, times[x][-k], times[x][-1]) if len(times[x]) >= k else (0, times[x][-1], 0)
                held.discard(min(held, key=key))
            held.add(r)
        times.setdefault(r, []).append(now)
    return hits


def arc_hits(accesses, c):
    """Adaptive replacement with four plain lists, oldest first, by its published cases."""
    t1, t2, b1, b2, p, hits = [], [], [], [], 0.0, 0

    def demote(from_b2):
        if t1 and (len(t1) > p or (from_b2 and len(t1) == p)) or not t2:
            b1.append(t1.pop(0))
        else:
            b2.append(t2.pop(0))

    for x in accesses:
        if x in t1 + t2:
            hits += 1
            (t1 if x in t1 else t2).remove(x)
            t2.append(x)
        elif x in b1:
            p = min(c, p + max(1, len(b2) / len(b1)))
            demote(False)
            b1.remove(x)
            t2.append(x)
        elif x in b2:
            p = max(0, p - max(1, len(b1) / len(b2)))
            demote(True)
            b2.remove(x)
            t2.append(x)
        else:
            if len(t1) + len(b1) == c:
                if len(t1) < c:
                    b1.pop(0)
                    demote(False)
                else:
                    t1.pop(0)
            elif len(t1) + len(t2) + len(b1) + len(b2) >= c:
                if len(t1) + len(t2) + len(b1) + len(b2) == 2 * c:
                    b2.pop(0)
                demote(False)
            t1.append(x)
    return hits
