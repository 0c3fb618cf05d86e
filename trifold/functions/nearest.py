"""The nearest rows of two tables of vectors held in one task, with the numbers that the column expressions give."""

from __future__ import annotations

from decimal import ROUND_HALF_UP, Decimal

import numpy as np

#: Queries and rows that are compared at once: their similarities stay in a core's cache.
STEP_QUERIES, STEP_ROWS = 64, 4_096


def rounded(x: np.ndarray, digits: int | None) -> np.ndarray:
    """``round(x, digits) + 0.0`` as Spark has it: half up on the shortest decimal form."""
    if digits is None:
        return x
    scale = 10.0**digits
    y = x * scale
    whole = np.rint(y)
    out = whole / scale  # the nearest double to that decimal, as both are exact below 2^53
    with np.errstate(invalid="ignore"):
        near_half = np.abs(np.abs(y - np.floor(y)) - 0.5) <= np.abs(y) * 2.0**-50 + 1e-9
    unsure = np.flatnonzero(np.isfinite(x) & (near_half | (np.abs(y) >= 2.0**53)))
    if len(unsure):
        values, place = np.unique(x[unsure], return_inverse=True)
        step = Decimal(1).scaleb(-digits)
        with_decimals = lambda v: float(Decimal(repr(v)).quantize(step, ROUND_HALF_UP)) if abs(v) < 1e18 else v
        out[unsure] = np.array([with_decimals(float(v)) for v in values])[place]
    return np.where(np.isfinite(x), out, x) + 0.0


def prepared(f: np.ndarray, how: str) -> tuple[np.ndarray, np.ndarray | None]:
    """Columns of the rows (centred for ``pearson``) and the rows' lengths where the measure needs them.

    Sums run over the components in order, as those of the column expressions do.
    """
    f = np.ascontiguousarray(f.T)
    if how == "pearson":
        total = np.zeros(f.shape[1])
        for c in f:
            total = total + c
        f = f - total / len(f)
    if how not in ("cosine", "pearson"):
        return f, None
    squares = np.zeros(f.shape[1])
    for c in f:
        squares = squares + c * c
    return f, np.sqrt(squares)


def likeness(g: np.ndarray, g_size: np.ndarray | None, f: np.ndarray, f_size: np.ndarray | None, how: str) -> np.ndarray:
    """All pairs of two prepared tables."""
    out, term = np.zeros((g.shape[1], f.shape[1])), np.empty((g.shape[1], f.shape[1]))
    for a, b in zip(g, f, strict=True):
        if how == "euclidean":
            np.subtract(b[None, :], a[:, None], out=term)
            np.multiply(term, term, out=term)
        else:
            np.multiply(b[None, :], a[:, None], out=term)
        out += term
    if how == "euclidean":
        return -np.sqrt(out)
    if how == "dot":
        return out
    size = f_size[None, :] * g_size[:, None]
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(size <= 0, 0.0, out / size)


def nearest(g: np.ndarray, f: np.ndarray, k: int, how: str, digits: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query, row, similarity): the first k rows of ``f`` for each row of ``g``, by rounded similarity, then by place.

    Every pair is compared.  Rows come in the order of their ties, so a later one must be better than
    the k-th so far; values that are not a number come first, as in Spark's order.
    """
    f, f_size = prepared(f, how)
    g, g_size = prepared(g, how)
    step = 0.0 if digits is None else 10.0**-digits
    found = []
    for low in range(0, g.shape[1], STEP_QUERIES):
        own, own_size = g[:, low : low + STEP_QUERIES], None if g_size is None else g_size[low : low + STEP_QUERIES]
        n = own.shape[1]
        q, c, s = np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64), np.zeros(0)
        kth = np.full(n, np.nan)  # no number yet: everything passes
        for start in range(0, f.shape[1], STEP_ROWS):
            sims = likeness(own, own_size, f[:, start : start + STEP_ROWS], None if f_size is None else f_size[start : start + STEP_ROWS], how)
            if start:
                passed = ~(sims <= (kth + 0.49 * step)[:, None])
            else:
                at = max(0, sims.shape[1] - k)
                passed = ~(sims < (np.partition(sims, at, axis=1)[:, at] - 1.01 * step)[:, None])
            new_q, new_c = np.nonzero(passed)
            if not len(new_q):
                continue
            q, c, s = np.concatenate([q, new_q]), np.concatenate([c, new_c + start]), np.concatenate([s, rounded(sims[passed], digits)])
            order = np.lexsort((c, -s, ~np.isnan(s), q))
            q, c, s = q[order], c[order], s[order]
            place = np.arange(len(q)) - np.searchsorted(q, q)
            q, c, s, place = (x[place < k] for x in (q, c, s, place))
            last = place == k - 1
            kth[q[last]] = s[last]
        found.append((q + low, c, s))
    q, c, s = (np.concatenate(x) for x in zip(*found, strict=True))
    return q, c, s
