"""Recompression of word sequences, many texts at once (numpy, inside Arrow batches).

A round names runs of one symbol, then pairs: every symbol is left or right by a bit of its name, and a left one followed
by a right one becomes one symbol. Names are hashes of what they stand for, so all tasks give the same names without a
common dictionary. With each symbol goes its context: the span of words that alone decides that the symbol is formed
there. Where a window of words holds a symbol's context, every other place with the same words has the same symbol.
"""

from __future__ import annotations

import numpy as np

from .words import mix

_RUN, _LEFT, _RIGHT, _TEXT = (np.uint64(x) for x in (0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0xFF51AFD7ED558CCD))
_BASE = 0x5851F42D4C957F2D
_BACK = pow(_BASE, -1, 1 << 64)


class Spans:
    """Hashes of any spans of a sequence of word hashes."""

    def __init__(self, h: np.ndarray):
        power = np.full(len(h) + 1, _BASE, np.uint64)
        back = np.full(len(h) + 1, _BACK, np.uint64)
        power[0] = back[0] = 1
        self.back = np.multiply.accumulate(back)
        self.sums = np.concatenate([np.zeros(1, np.uint64), np.add.accumulate(h * np.multiply.accumulate(power)[:-1])])

    def of(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        return mix((self.sums[hi] - self.sums[lo]) * self.back[lo] ^ ((hi - lo).astype(np.uint64) * _TEXT))


def symbols(h: np.ndarray, n: np.ndarray, rounds: int, run_every: int = 2) -> tuple[np.ndarray, ...]:
    """(name, first word, context's first word and end) of the symbols after so many rounds, in order.

    h: the words of all texts, one after the other; n: their numbers. A text's border counts as a word outside of it.
    """
    ends = np.cumsum(n)
    doc = np.repeat(np.arange(len(n)), n)
    name = mix(h)
    lo = np.arange(len(h))
    clo, chi = lo.copy(), lo + 1
    first, last = (ends - n)[doc], ends[doc]
    for k in range(rounds):
        if k % run_every == 0:
            new = np.ones(len(name), bool)
            new[1:] = (name[1:] != name[:-1]) | (doc[1:] != doc[:-1])
            at = np.flatnonzero(new)
            size = np.diff(np.append(at, len(name)))
            end = at + size - 1
            before, after = np.maximum(at - 1, 0), np.minimum(end + 1, len(name) - 1)
            opens, closes = (at == 0) | (doc[before] != doc[at]), (end + 1 >= len(name)) | (doc[after] != doc[at])
            clo, chi = np.where(opens, first[at] - 1, clo[before]), np.where(closes, last[at] + 1, chi[after])
            name = np.where(size > 1, mix(name[at] ^ size.astype(np.uint64) * _RUN), name[at])
            lo, doc, first, last = lo[at], doc[at], first[at], last[at]
        if not len(name):
            break
        right = (mix(name ^ np.uint64((0x85EBCA77C2B2AE63 * (k + 1)) % (1 << 64))) & np.uint64(1)).astype(bool)
        joins = np.zeros(len(name), bool)  # with the next one
        joins[:-1] = ~right[:-1] & right[1:] & (doc[1:] == doc[:-1])
        joined = np.zeros(len(name), bool)
        joined[1:] = joins[:-1]
        at = np.flatnonzero(~joined)
        pair, second = joins[at], right[at]
        before, after = np.maximum(at - 1, 0), np.minimum(at + 1, len(name) - 1)
        opens, closes = (at == 0) | (doc[before] != doc[at]), (at + 1 >= len(name)) | (doc[after] != doc[at])
        # one alone on the right looks at the one before; one alone on the left, at the one after
        clo = np.where(~pair & second, np.where(opens, first[at] - 1, clo[before]), clo[at])
        chi = np.where(pair, chi[after], np.where(second, chi[at], np.where(closes, last[at] + 1, chi[after])))
        name = np.where(pair, mix(mix(name[at] ^ _LEFT) + (name[after] ^ _RIGHT)), name[at])
        lo, doc, first, last = lo[at], doc[at], first[at], last[at]
    return name, lo, clo, chi


def blocks(h: np.ndarray, n: np.ndarray, window: int, rounds: int) -> tuple[np.ndarray, ...]:
    """(anchor, content, text number, first and last window start in the text) for runs of windows with one anchor.

    A window's anchor is, of the symbols whose context it holds, the one with the least hash of symbol and context; it
    depends on the window's words alone. A window without one is a run by itself, its words being the anchor. The
    content is a hash of all words that the run's windows cover, and of the anchor's place in them.
    """
    many = np.maximum(n - window + 1, 0)
    doc = np.repeat(np.arange(len(n)), many)
    if not len(doc):
        return tuple(np.zeros(0, t) for t in (np.uint64, np.uint64, np.int64, np.int64, np.int64))
    starts = np.cumsum(n) - n
    s = np.arange(len(doc)) - np.repeat(np.cumsum(many) - many, many) + starts[doc]
    spans = Spans(h)
    name, lo, clo, chi = symbols(h, n, rounds)
    a, b = np.searchsorted(clo, s, "left"), np.searchsorted(chi, s + window, "right") - 1
    inside = np.clip(clo, 0, len(h)), np.clip(np.minimum(chi, np.maximum(clo, 0) + window), 0, len(h))
    key = mix(spans.of(*inside) ^ mix(name + (lo - clo).astype(np.uint64)))
    has = a <= b
    best = np.full(len(s), -1)
    if has.any():  # least key between a and b, from the least of the two longest stretches of a power of two
        level = np.zeros(len(s), np.int64)
        level[has] = np.log2((b - a + 1)[has]).astype(np.int64)
        least = np.arange(len(key))
        for k in range(int(level.max()) + 1):
            if k:
                step = 1 << (k - 1)
                other = least[step:]
                mine = least[: len(other)]
                least = np.where(key[mine] <= key[other], mine, other)
            use = np.flatnonzero(has & (level == k))
            x, y = least[a[use]], least[b[use] - (1 << k) + 1]
            best[use] = np.where(key[x] <= key[y], x, y)
    new = np.ones(len(s), bool)
    new[1:] = (best[1:] != best[:-1]) | (doc[1:] != doc[:-1]) | ~has[1:]
    at = np.flatnonzero(new)
    end = np.append(at[1:], len(s)) - 1
    content = spans.of(s[at], s[end] + window)
    own = has[at]
    anchor = np.where(own, key[best[at]], content)
    place = np.where(own, lo[best[at]] - s[at], 0)
    d = doc[at]
    return anchor, mix(content ^ mix(place.astype(np.uint64))), d, s[at] - starts[d], s[end] - starts[d]
