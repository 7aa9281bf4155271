"""Small dense matrices: the walk kernel, finite series, repair of singular matrices, and the dense walk as an oracle."""

from __future__ import annotations

import numpy as np


def is_convergent(mat: np.ndarray) -> bool:
    """Whether the powers of a square matrix vanish: its spectral radius is below 1."""
    return bool(np.abs(np.linalg.eigvals(mat)).max(initial=0.0) < 1)


def series_inverse(mat: np.ndarray, order: int | None = None) -> np.ndarray:
    """Sum of all powers of a convergent matrix, or of the powers up to `order` (1: the first-order approximation)."""
    one = np.eye(len(mat))
    if order is None:
        return np.linalg.inv(one - mat)
    total, power = one.copy(), one
    for _ in range(order):
        power = power @ mat
        total = total + power
    return total


def power(mat: np.ndarray, n: int) -> tuple[np.ndarray, int]:
    """mat to the n by squaring, and the number of products used."""
    out, base, products = None, mat, 0
    while n:
        if n & 1:
            if out is None:
                out = base
            else:
                out, products = out @ base, products + 1
        n >>= 1
        if n:
            base, products = base @ base, products + 1
    return (np.eye(len(mat)) if out is None else out), products


def finite_series(mat: np.ndarray, l: int, start: int = 0) -> np.ndarray:
    """Sum of the powers start (0 or 1) to l: one inverse, one power, one product."""
    one = np.eye(len(mat))
    left, right = one - mat, one - power(mat, l + 1)[0]
    try:
        out = np.linalg.solve(left, right)
    except np.linalg.LinAlgError:  # no inverse: repaired first
        out = np.linalg.solve(full_rank(left), right)
    return out - (one if start else 0)


def doubled_series(mat: np.ndarray, l: int) -> np.ndarray:
    """Sum of the powers 1 to l by doubling the sum's length: about 2 log l products and no inverse."""

    def sums(n: int, onward: bool) -> tuple[np.ndarray, np.ndarray | None]:
        if n == 1:
            return mat, mat
        half, power_ = sums(n // 2, True)
        square = power_ @ power_ if onward or n < 4 or n % 2 else None
        total = half + (square if n < 4 else power_ @ half)
        if n % 2 == 0:
            return total, square
        following = square @ mat
        return total + following, following

    return sums(l, False)[0] if l > 0 else np.zeros_like(mat)


def full_rank(mat: np.ndarray, tiny: float = 1e-8) -> np.ndarray:
    """The matrix with its zero singular values replaced by distinct tiny ones."""
    u, s, vt = np.linalg.svd(mat)
    zero = np.flatnonzero(s <= s.max(initial=1.0) * 1e-12)
    s[zero] = tiny * (1 + np.arange(len(zero))[::-1])
    return (u * s) @ vt


def frobenius_gap(a: np.ndarray, b: np.ndarray) -> float:
    return float(np.linalg.norm(a - b))


def multiplication_count(l: int, mode: str) -> tuple[int, int]:
    """Matrix products of one similarity evaluation up to walk length l: by the cost formula, and as counted here."""
    if mode == "power":
        return l - 1, l - 1
    return int(np.ceil(np.log2(l + 1))) + 1, power(np.eye(1), l + 1)[1] + 1


def kernel(b: np.ndarray, c: float, l: int, mode: str = "series") -> np.ndarray:
    """Sum over k = 1..floor(l/2) of c (1-c)^(2k) B^(k-1)."""
    terms, q = l // 2, (1 - c) ** 2 * b
    if terms < 1:
        return np.zeros_like(b)
    if mode == "series":
        return c * (1 - c) ** 2 * finite_series(q, terms - 1)
    total, step = np.eye(len(b)), np.eye(len(b))
    for _ in range(terms - 1):
        step = step @ q
        total = total + step
    return c * (1 - c) ** 2 * total


def symmetric_root(h: np.ndarray) -> np.ndarray:
    value, vector = np.linalg.eigh((h + h.T) / 2)
    return (vector * np.sqrt(np.maximum(value, 0))) @ vector.T


def safe_divide(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.divide(a, b, out=np.zeros(np.broadcast(a, b).shape), where=np.broadcast_to(b, np.broadcast(a, b).shape) != 0)


def walk_dense(counts: np.ndarray, alpha: np.ndarray, c: float = 0.2, l: int = 8, mode: str = "power") -> np.ndarray:
    """The whole (n+m) x (n+m) walk matrix of a small cycle, for tests and exports."""
    n, m = counts.shape
    step = np.zeros((n + m, n + m))
    step[:n, n:] = safe_divide(counts * alpha, (counts @ alpha)[:, None])
    step[n:, :n] = safe_divide(counts, counts.sum(0)[None, :]).T
    if mode == "series":
        # the graph is bipartite: walks of even length stay on one side, those of odd length take one more step
        there, back = (1 - c) * step[:n, n:], (1 - c) * step[n:, :n]
        if l >= 2:
            step[:n, :n], step[n:, n:] = doubled_series(there @ back, l // 2), doubled_series(back @ there, l // 2)
        short = np.eye(m) + doubled_series(back @ there, (l - 1) // 2)
        step[:n, n:], step[n:, :n] = there @ short, short @ back
        return c * step
    scaled = (1 - c) * step
    total, now = scaled.copy(), scaled
    for _ in range(l - 1):
        now = now @ scaled
        total += now
    return c * total


def walk_rows(step: np.ndarray, back: np.ndarray, many: np.ndarray, at: slice, c: float = 0.2, l: int = 8, mode: str = "power") -> np.ndarray:
    """Rows `at` of the extents' block of the walk matrix; extent v stands for many[v] equal ones, a column is the score to one of them.

    step (n x m) and back (m x n) are the steps to patterns and to extents. power: one whole row block after the other, step by step. series: the sum over
    twice as many walks from the sum over half of them and one product of the row block, about 2 log l of them.
    """
    there, back = (1 - c) * step, (1 - c) * back
    whole = many[:, None] * there
    if l < 2:
        return np.zeros((len(there[at]), back.shape[1]))
    if mode == "power":
        now, total = there[at], None
        for k in range(2, l + 1):
            if k % 2:
                now = now @ whole
            else:
                now = now @ back
                if total is None:
                    total = now.copy()
                else:
                    total += now
        total *= c
        return total
    turn, power_ = back @ whole, np.eye(len(back))  # power_ is turn to the (walks so far - 1)
    first = there[at] @ back
    total = first
    for bit in bin(l // 2)[3:]:
        total = total + ((total @ whole) @ power_) @ back
        power_ = power_ @ turn @ power_
        if bit == "1":
            total = first + (total @ whole) @ back
            power_ = power_ @ turn
    return c * total
