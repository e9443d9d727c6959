"""BagMinHash signatures of weighted sets, many at once.

Every element has a Poisson process over (time, weight level, signature component): unit rate for a unit of weight, the
component drawn evenly. A component's value is the earliest time of a point below the element's weight, over all
elements; two sets agree in a component with the probability of their weighted Jaccard similarity. Levels are whole
numbers, so counts are represented exactly. They are cut into (0,1], (1,2], (2,4], (4,8] ...; each interval has its
first point, and is then split: the half that the point falls into goes on from it, the other has its own first point
after it; intervals of one level go on point by point. The splits depend on the element alone, so sets with different
weights see the same points. An interval whose next point is later than any that can count is left unsplit, which is
what makes large weights cheap. That time is one by which a set's components are all likely filled; sets that aren't
are done again with a later one, without another result.
"""

from __future__ import annotations

import numpy as np

from .words import mix

_STEP, _LEFT, _RIGHT, _PART, _ROOT = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xD1B54A32D192ED03, 0x8CB92BA72F3D8DD7, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB))


def _uniform(s: np.ndarray) -> np.ndarray:
    return ((s >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53


def signatures(doc: np.ndarray, element: np.ndarray, count: np.ndarray, docs: int, m: int) -> np.ndarray:
    """docs x m values; +inf for sets without elements. doc must be ascending."""
    out = np.full(docs * m, np.inf)
    weight = np.bincount(doc, count, docs)
    todo = weight > 0
    reach = np.log(m) + 1.5
    while todo.any():
        limit = np.where(todo, m * reach / np.maximum(weight, 1), 0.0)
        use = todo[doc]
        _points(out, doc[use], element[use], count[use], limit, m)
        todo &= np.isinf(out.reshape(docs, m)).any(axis=1)
        reach *= 1.6
    return out.reshape(docs, m)


def _points(out: np.ndarray, doc: np.ndarray, element: np.ndarray, count: np.ndarray, limit: np.ndarray, m: int) -> None:
    roots = 1 + np.ceil(np.log2(count)).astype(np.int64)
    e = np.repeat(np.arange(len(doc)), roots)
    k = np.arange(len(e)) - np.repeat(np.cumsum(roots) - roots, roots)
    hi = np.left_shift(1, k)
    lo = np.where(k == 0, 0, hi >> 1)
    s = mix(element[e] ^ (_ROOT * (k + 1).astype(np.uint64)))  # an interval's state
    t = -np.log(_uniform(s)) / (hi - lo)
    p, new = s, np.ones(len(s), bool)  # the state that made the point at t; whether it isn't counted yet
    c, d = count[e], doc[e]
    live = t <= limit[d]
    while live.any():
        s, t, p, new, lo, hi, c, d = (x[live] for x in (s, t, p, new, lo, hi, c, d))
        now = new & (hi <= c)
        np.minimum.at(out, d[now] * m + (mix(p[now] ^ _PART) % np.uint64(m)).astype(np.int64), t[now])
        new = new & ~now
        one = hi - lo == 1
        s1 = mix(s[one] + _STEP)
        t1 = t[one] - np.log(_uniform(s1))
        s, t, p, new, lo, hi, cs, ds, c1, d1, lo1, hi1 = *(x[~one] for x in (s, t, p, new, lo, hi, c, d)), c[one], d[one], lo[one], hi[one]
        mid, left = (lo + hi) >> 1, _uniform(mix(s ^ _PART ^ _STEP)) < 0.5
        sl, sr = mix(s ^ _LEFT), mix(s ^ _RIGHT)
        tl = np.where(left, t, t - np.log(_uniform(sl)) / (mid - lo))
        tr = np.where(left, t - np.log(_uniform(sr)) / (hi - mid), t)
        p = np.concatenate([s1, np.where(left, p, sl), np.where(left, sr, p)])
        new = np.concatenate([np.ones(len(s1), bool), np.where(left, new, True), np.where(left, True, new)])
        s, t = np.concatenate([s1, sl, sr]), np.concatenate([t1, tl, tr])
        lo, hi = np.concatenate([lo1, lo, mid]), np.concatenate([hi1, mid, hi])
        c, d = np.concatenate([c1, cs, cs]), np.concatenate([d1, ds, ds])
        live = (t <= limit[d]) & (lo < c)


def overlap(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """The exact weighted Jaccard similarity of two multisets (ascending hashes, counts); two empty ones are alike."""
    total = a[1].sum() + b[1].sum()
    if not total:
        return 1.0
    _, i, j = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    both = np.minimum(a[1][i], b[1][j]).sum()
    return both / (total - both)
