"""Dense transforms of one chunk in numpy, in the exact sum and difference form."""

from __future__ import annotations

import numpy as np


def forward_axis(a: np.ndarray, axis: int) -> np.ndarray:
    """Full transform along an axis in linear layout: total first, then gaps by falling level."""
    a = np.moveaxis(a, axis, 0).copy()
    n = a.shape[0]
    while n > 1:
        left, right = a[0:n:2].copy(), a[1:n:2].copy()
        n //= 2
        a[:n], a[n : 2 * n] = left + right, left - right
    return np.moveaxis(a, 0, axis)


def inverse_axis(a: np.ndarray, axis: int) -> np.ndarray:
    """Back from the linear layout; in integers the halves are exact."""
    a = np.moveaxis(a, axis, 0).copy()
    n = 1
    while n < a.shape[0]:
        total, gap = a[:n].copy(), a[n : 2 * n].copy()
        both = (total + gap, total - gap)
        halves = [x // 2 if np.issubdtype(a.dtype, np.integer) else x / 2 for x in both]
        a[0 : 2 * n : 2], a[1 : 2 * n : 2] = halves
        n *= 2
    return np.moveaxis(a, 0, axis)


def forward(a: np.ndarray, lead: int = 0) -> np.ndarray:
    """All axes but the first ``lead``, which number cubes."""
    for axis in range(lead, a.ndim):
        a = forward_axis(a, axis)
    return a


def inverse(a: np.ndarray) -> np.ndarray:
    for axis in range(a.ndim):
        a = inverse_axis(a, axis)
    return a


def linear_address(o: np.ndarray, m: int) -> tuple[np.ndarray, np.ndarray]:
    """(level, position) of places in the linear layout of a side of 2^m; the total is level -m."""
    o = np.asarray(o, np.int64)
    top = np.where(o > 0, np.frexp(np.maximum(o, 1).astype(np.float64))[1] - 1, 0)
    return np.where(o > 0, m - top, -m), np.where(o > 0, o - (1 << top), 0)


def linear_place(lev: np.ndarray, pos: np.ndarray, m: int) -> np.ndarray:
    return np.where(lev > 0, (1 << np.maximum(m - lev, 0)) + pos, 0)


def cubic_levels(a: np.ndarray, lead: int = 0) -> list[tuple[int, int, np.ndarray]]:
    """(level, orientation mask, array of values by position) of a cube; mask 0 only at the top: the total.

    The first ``lead`` axes number cubes that are transformed together.
    """
    out, d, level = [], a.ndim - lead, 0
    while a.shape[-1] > 1:
        level += 1
        parts = {0: a}
        for axis in range(d):
            new = {}
            for mask, x in parts.items():
                whole = (slice(None),) * (axis + lead)
                even, odd = x[(*whole, slice(0, None, 2))], x[(*whole, slice(1, None, 2))]
                new[mask], new[mask | 1 << axis] = even + odd, even - odd
            parts = new
        out += [(level, mask, x) for mask, x in parts.items() if mask]
        a = parts[0]
    out.append((level, 0, a))
    return out


def cubic_inverse(levels: dict[tuple[int, int], np.ndarray], d: int, m: int) -> np.ndarray:
    """The cube from its total (m, 0) and its oriented values by (level, mask)."""
    a = levels[m, 0]
    for level in range(m, 0, -1):
        size = a.shape[0]
        parts = {mask: levels.get((level, mask), np.zeros((size,) * d, a.dtype)) for mask in range(1, 1 << d)}
        parts[0] = a
        for axis in range(d):
            new = {}
            for mask in {k & ~(1 << axis) for k in parts}:
                s, g = parts[mask], parts[mask | 1 << axis]
                shape = list(s.shape)
                shape[axis] *= 2
                x = np.empty(shape, s.dtype)
                even = [slice(None)] * d
                odd = [slice(None)] * d
                even[axis], odd[axis] = slice(0, None, 2), slice(1, None, 2)
                x[tuple(even)], x[tuple(odd)] = (s + g) // 2, (s - g) // 2
                new[mask] = x
            parts = new
        a = parts[0]
    return a
