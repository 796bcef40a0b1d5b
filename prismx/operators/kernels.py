"""What a leaf does: a dense product of two small matrices, by BLAS or by explicit recursion."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np

#: Integers below it are exact as doubles.
EXACT = 2**53


def product(a: np.ndarray, b: np.ndarray, kind: str = "blas") -> np.ndarray:
    """a @ b; integer operands give exact integers, through doubles where these are exact."""
    if kind == "oblivious":
        return oblivious(a, b)
    if kind == "blocked":
        return blocked(a, b)
    if a.dtype.kind in "iu" and a.size and b.size:
        largest = float(np.abs(a).max()) * float(np.abs(b).max()) * a.shape[1]
        if largest < EXACT:
            return np.rint(a.astype(np.float64) @ b.astype(np.float64)).astype(np.int64)
        if largest >= 2**63:
            raise OverflowError("the product's entries may exceed 64 bits")
    return a @ b


def prepared(a: np.ndarray, b: np.ndarray, kind: str = "blas") -> Callable[[int, int], np.ndarray]:
    """:func:`product` of a range of rows of ``a`` with ``b``; both are checked and converted once."""
    if kind == "blas" and a.dtype.kind in "iu" and a.size and b.size and float(np.abs(a).max()) * float(np.abs(b).max()) * a.shape[1] < EXACT:
        x, y = a.astype(np.float64), b.astype(np.float64)
        return lambda lo, hi: np.rint(x[lo:hi] @ y).astype(np.int64)
    return lambda lo, hi: product(a[lo:hi], b, kind)


def _by(columns: list[np.ndarray], key: int) -> list[np.ndarray]:
    """Columns in the order of one of them; those in order stay as they are."""
    if (columns[key][1:] >= columns[key][:-1]).all():
        return columns
    order = np.argsort(columns[key], kind="stable")
    return [c[order] for c in columns]


def coordinate_products(a: list[np.ndarray], b: list[np.ndarray], width: int, most: int = 1 << 18, whole: bool = False) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """``(i, j, v)`` of products of coordinates ``(i, t, v)`` and ``(t, j, w)``, about ``most`` multiplications at once.

    Cells of the same place are added up within what is made at once, not beyond it; with ``whole``,
    a row that goes on is held back until it ends, so each place is given once.
    """
    i, t, v = _by(a, 0)
    u, j, w = _by(b, 0)
    if len(u) and int(u[-1]) <= 4 * (len(t) + len(u)):
        starts = np.concatenate([[0], np.cumsum(np.bincount(u, minlength=max(int(t.max(initial=0)), int(u[-1])) + 1))])
        first = starts[t]
        times = starts[1:][t] - first
    else:
        first = np.searchsorted(u, t)
        times = np.searchsorted(u, t, "right") - first
    if v.dtype.kind in "iu" and v.size and w.size:
        one = float(np.abs(v).max()) * float(np.abs(w).max())
        if one * len(t) >= 2**63 and one * len(np.unique(t)) >= 2**63:
            raise OverflowError("the product's entries may exceed 64 bits")
    ends = np.cumsum(times)
    held = np.zeros(0, np.int64), np.zeros(0, np.result_type(v, w))
    lo = 0
    while lo < len(i):
        done = int(ends[lo - 1]) if lo else 0
        hi = max(lo + 1, int(np.searchsorted(ends, done + max(most, 2 * len(held[0])), "right")))
        n = times[lo:hi]
        total = int(n.sum())
        if total:
            spot = np.arange(total) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first[lo:hi], n)
            key, made = np.repeat(i[lo:hi].astype(np.int64), n) * width + j[spot], np.repeat(v[lo:hi], n) * w[spot]
            key, made = np.concatenate([held[0], key]), np.concatenate([held[1], made])
            order = np.argsort(key, kind="stable")
            key, made = key[order], made[order]
            starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            key, made = key[starts], np.add.reduceat(made, starts)
            end = int(np.searchsorted(key, int(i[hi]) * width)) if whole and hi < len(i) else len(key)
            held = key[end:], made[end:]
            if end:
                yield key[:end] // width, key[:end] % width, made[:end]
        lo = hi
    if len(held[0]):
        yield held[0] // width, held[0] % width, held[1]


def oblivious(a: np.ndarray, b: np.ndarray, least: int = 32) -> np.ndarray:
    """Halves the largest dimension down to ``least``: good for every cache without knowing any."""
    out = np.zeros((a.shape[0], b.shape[1]), np.result_type(a, b))
    todo = [(0, a.shape[0], 0, a.shape[1], 0, b.shape[1])]
    while todo:
        m0, m1, k0, k1, n0, n1 = todo.pop()
        m, k, n = m1 - m0, k1 - k0, n1 - n0
        if max(m, k, n) <= least:
            out[m0:m1, n0:n1] += a[m0:m1, k0:k1] @ b[k0:k1, n0:n1]
        elif n >= m and n >= k:
            h = n0 + n // 2
            todo += [(m0, m1, k0, k1, h, n1), (m0, m1, k0, k1, n0, h)]
        elif m >= k:
            h = m0 + m // 2
            todo += [(h, m1, k0, k1, n0, n1), (m0, h, k0, k1, n0, n1)]
        else:
            h = k0 + k // 2
            todo += [(m0, m1, h, k1, n0, n1), (m0, m1, k0, h, n0, n1)]
    return out


def blocked(a: np.ndarray, b: np.ndarray, cache_words: int = 3 * 64 * 64) -> np.ndarray:
    """Square blocks, three of which fit a cache of ``cache_words``."""
    s = max(1, int((cache_words / 3) ** 0.5))
    out = np.zeros((a.shape[0], b.shape[1]), np.result_type(a, b))
    for i in range(0, a.shape[0], s):
        for j in range(0, b.shape[1], s):
            for t in range(0, a.shape[1], s):
                out[i : i + s, j : j + s] += a[i : i + s, t : t + s] @ b[t : t + s, j : j + s]
    return out
