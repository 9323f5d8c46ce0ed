"""The same distances and bounds on NumPy arrays, one box or many against many: shapes broadcast,
coordinates are the last axis, results are squared."""

from __future__ import annotations

import numpy as np


def gap2(al, ah, bl, bh):
    g = np.maximum(0.0, np.maximum(al - bh, bl - ah))
    return (g * g).sum(-1)


def far2(al, ah, bl, bh):
    m = np.maximum(np.abs(ah - bl), np.abs(bh - al))
    return (m * m).sum(-1)


def lb2(al, ah, bl, bh):
    g = np.maximum(0.0, np.maximum(al - bh, bl - ah))
    own = g * g
    low = np.maximum(0.0, np.maximum(al - bh, bl - al))
    high = np.maximum(0.0, np.maximum(ah - bh, bl - ah))
    return own.sum(-1) + (np.maximum(low * low, high * high) - own).max(-1)


def _saved(al, ah, bl, bh, m2):
    to_lo, to_hi = np.maximum(np.abs(al - bl), np.abs(ah - bl)), np.maximum(np.abs(al - bh), np.abs(ah - bh))
    best = np.minimum(to_lo, to_hi)
    return m2 - best * best


def ub_safe2(al, ah, bl, bh):
    m = np.maximum(np.abs(ah - bl), np.abs(bh - al))
    m2 = m * m
    return m2.sum(-1) - _saved(al, ah, bl, bh, m2).max(-1)


def ub2(al, ah, bl, bh):
    m = np.maximum(np.abs(ah - bl), np.abs(bh - al))
    m2 = m * m
    whole, s = m2.sum(-1), _saved(al, ah, bl, bh, m2)
    d = s.shape[-1]
    if d == 1:
        return whole - s[..., 0]
    order = np.sort(s, axis=-1)
    first, second = order[..., -1:], order[..., -2:-1]
    other = np.where(s == first, np.where((s == first).sum(-1, keepdims=True) > 1, first, second), first)
    rest, out = whole[..., None] - m2, None
    for v in (al, ah):
        p, q = np.abs(v - bl), np.abs(v - bh)
        near, far = np.minimum(p, q), np.maximum(p, q)
        cost = np.minimum(rest + near * near, rest + far * far - other).max(-1)
        out = cost if out is None else np.maximum(out, cost)
    return out


def brute(x: np.ndarray, y: np.ndarray, block: int = 1 << 22) -> np.ndarray:
    """Squared distance of each row of x to its nearest of y, in blocks of bounded size."""
    out, step = np.empty(len(x)), max(1, block // max(1, len(y) * x.shape[1]))
    for k in range(0, len(x), step):
        diff = x[k : k + step, None, :] - y[None, :, :]
        out[k : k + step] = (diff * diff).sum(-1).min(1)
    return out


def farthest(x: np.ndarray, y: np.ndarray, size: int = 256, first: int = 32, cells: int = 1 << 17) -> float:
    """The greatest of the squared distances of rows of x to their nearest of y. Blocks of y lower what each row of x can
    reach; the `first` rows that reach most are finished at once, and rows that can't pass the greatest are left out."""
    def near(rows: np.ndarray, some: np.ndarray) -> np.ndarray:
        out, step = np.empty(len(rows)), max(1, cells // len(some))
        for k in range(0, len(rows), step):
            d2 = np.square(rows[k : k + step, :1] - some[:, 0])
            for i in range(1, x.shape[1]):
                d2 += np.square(rows[k : k + step, i : i + 1] - some[:, i])
            out[k : k + step] = d2.min(1)
        return out

    best, left, most = -1.0, np.arange(len(x)), np.full(len(x), np.inf)
    order = np.random.default_rng(0).permutation(len(y))
    k = 0
    while len(left) and k < len(y):
        most[left] = np.minimum(most[left], near(x[left], y[order[k : k + size]]))
        k, size = k + size, size * 2
        if k >= len(y):
            return float(max(best, most[left].max()))
        top = left[np.argsort(most[left])[-first:]]
        whole = np.minimum(most[top], np.concatenate([near(x[top], y[order[a : a + (1 << 14)]])[None] for a in range(k, len(y), 1 << 14)]).min(0))
        best, most[top] = max(best, float(whole.max())), -1.0
        left = left[most[left] > best]
    return float(best)


def bounds2(al, ah, bl, bh, gaps: bool = False):
    """lb2 and ub2, and gap2 if asked for, of boxes that are broadcast against each other, with what they share
    computed once."""
    if al.shape[-1] != 2:
        return lb2(al, ah, bl, bh), ub2(al, ah, bl, bh), gap2(al, ah, bl, bh) if gaps else None
    l0, h0, l1, h1 = al[..., 0], ah[..., 0], al[..., 1], ah[..., 1]
    m0, n0, m1, n1 = bl[..., 0], bh[..., 0], bl[..., 1], bh[..., 1]
    # of one coordinate: the gap, the gaps of both ends, how far at most, and both ends to the nearer and farther end
    u0, v0, u1, v1 = m0 - l0, h0 - n0, m1 - l1, h1 - n1
    s0, t0, s1, t1 = n0 - l0, h0 - m0, n1 - l1, h1 - m1
    zero = 0.0
    lo0, hi0 = np.maximum(np.maximum(u0, -s0), zero) ** 2, np.maximum(np.maximum(v0, -t0), zero) ** 2
    lo1, hi1 = np.maximum(np.maximum(u1, -s1), zero) ** 2, np.maximum(np.maximum(v1, -t1), zero) ** 2
    g0, g1 = np.maximum(np.maximum(-t0, -s0), zero) ** 2, np.maximum(np.maximum(-t1, -s1), zero) ** 2
    low = np.maximum(np.maximum(lo0, hi0) + g1, np.maximum(lo1, hi1) + g0)
    uu0, vv0, uu1, vv1, ss0, tt0, ss1, tt1 = u0 * u0, v0 * v0, u1 * u1, v1 * v1, s0 * s0, t0 * t0, s1 * s1, t1 * t1
    far0, far1 = np.maximum(ss0, tt0), np.maximum(ss1, tt1)
    side0, side1 = np.minimum(np.maximum(uu0, tt0), np.maximum(ss0, vv0)), np.minimum(np.maximum(uu1, tt1), np.maximum(ss1, vv1))
    # an end against its nearer end with all of the other coordinate, or its farther end with the other's nearer side
    face = lambda near, over, all_, part: np.minimum(np.minimum(near, over) + all_, np.maximum(near, over) + part)
    high = np.maximum(np.maximum(face(uu0, ss0, far1, side1), face(tt0, vv0, far1, side1)), np.maximum(face(uu1, ss1, far0, side0), face(tt1, vv1, far0, side0)))
    return low, high, g0 + g1 if gaps else None
