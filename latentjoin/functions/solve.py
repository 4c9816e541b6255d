"""Ridge systems of many rows at once: as SQL expressions for small ranks, and as batched array kernels for any."""

from __future__ import annotations

import numpy as np

MODES = ("explicit_weighted", "explicit", "implicit", "nonnegative", "approximate")


def system_sums(rank: int, value: str = "rating", f: str = "f") -> list[str]:
    """Aggregates for the normal equations of a row: lower triangle g_ij, right side b_i and count n."""
    g = [f"sum({f}{i} * {f}{j}) AS g_{i}_{j}" for i in range(1, rank + 1) for j in range(1, i + 1)]
    return [*g, *(f"sum({value} * {f}{i}) AS b_{i}" for i in range(1, rank + 1)), "count(*) AS n"]


def cholesky_stages(rank: int, ridge: str, out: str = "f") -> list[list[str]]:
    """An unrolled Cholesky solve as select items: each stage is to be added to the columns of those before it.

    Stages keep expressions short: if all were one select, an engine that replaces names by what they stand for would
    multiply the work at every column. The last ``rank`` names, ``f1`` to ``fr``, are the solution.
    """
    stages = []
    for k in range(1, rank + 1):
        less = "".join(f" - l_{k}_{j} * l_{k}_{j}" for j in range(1, k))
        stages.append([f"sqrt(g_{k}_{k} + {ridge}{less}) AS l_{k}_{k}"])
        below = [f"(g_{i}_{k}{''.join(f' - l_{i}_{j} * l_{k}_{j}' for j in range(1, k))}) / l_{k}_{k} AS l_{i}_{k}" for i in range(k + 1, rank + 1)]
        if below:
            stages.append(below)
    for i in range(1, rank + 1):
        stages.append([f"(b_{i}{''.join(f' - l_{i}_{j} * y_{j}' for j in range(1, i))}) / l_{i}_{i} AS y_{i}"])
    for i in range(rank, 0, -1):
        stages.append([f"(y_{i}{''.join(f' - l_{j}_{i} * {out}{j}' for j in range(i + 1, rank + 1))}) / l_{i}_{i} AS {out}{i}"])
    return stages


def solve_spd(g: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Solutions of g x = b for a stack of symmetric systems; singular ones get the least-norm solution."""
    try:
        return np.linalg.solve(g, b[..., None])[..., 0]
    except np.linalg.LinAlgError:
        return np.stack([np.linalg.lstsq(m, v, rcond=None)[0] for m, v in zip(g, b, strict=True)]) if len(b) else b


def solve_nonnegative(g: np.ndarray, b: np.ndarray, sweeps: int = 60) -> np.ndarray:
    """Projected coordinate descent on the quadratic form, all rows in step."""
    x = np.maximum(solve_spd(g, b), 0)
    diagonal = np.maximum(np.einsum("nii->ni", g), 1e-30)
    for _ in range(sweeps):
        for k in range(b.shape[1]):
            slope = np.einsum("ni,ni->n", g[:, k], x) - b[:, k]
            x[:, k] = np.maximum(x[:, k] - slope / diagonal[:, k], 0)
    return x


def solve_approximate(g: np.ndarray, b: np.ndarray, steps: int = 3) -> np.ndarray:
    """A few conjugate-gradient steps from zero: steps * r^2 work a row, not r^3."""
    x, res = np.zeros_like(b), b.copy()
    way, size = res.copy(), np.einsum("ni,ni->n", res, res)
    for _ in range(steps):
        ahead = np.einsum("nij,nj->ni", g, way)
        step = size / np.maximum(np.einsum("ni,ni->n", way, ahead), 1e-300)
        x += step[:, None] * way
        res -= step[:, None] * ahead
        new = np.einsum("ni,ni->n", res, res)
        way = res + (new / np.maximum(size, 1e-300))[:, None] * way
        size = new
    return x


def systems(offsets: np.ndarray, cols: np.ndarray, vals: np.ndarray, fixed: np.ndarray, alpha: float | None = None, budget: int = 1 << 22):
    """Normal equations without ridge of ragged rows: yields (row numbers, counts, G, b) for groups of rows of like length.

    ``fixed`` has one more row than ids, of zeros, to pad with. With ``alpha`` the confidence weighting of implicit
    strengths: G holds the weighted part on top of the Gram matrix of all, and b the weights of the positive.
    """
    length = np.diff(offsets)
    order = np.argsort(length, kind="stable")
    rank, pad, at = fixed.shape[1], len(fixed) - 1, 0
    while at < len(order):
        # rows by rising length, as many as the budget for gathered values holds
        take = 1
        step = max(1, budget // max(1, rank * max(1, int(length[order[at]]))))
        top = min(len(order), at + step)
        while top > at + 1 and (top - at) * max(1, int(length[order[top - 1]])) * rank > 2 * budget:
            top = at + (top - at + 1) // 2
        take = top - at
        rows = order[at : at + take]
        at += take
        wide = max(1, int(length[rows[-1]]))
        place = offsets[rows][:, None] + np.arange(wide)
        there = np.arange(wide) < length[rows][:, None]
        place = np.where(there, place, 0)
        idx = np.where(there, cols[place] if len(cols) else pad, pad)
        val = np.where(there, vals[place] if len(vals) else 0.0, 0.0)
        x = fixed[idx]
        xt = x.transpose(0, 2, 1)
        if alpha is None:
            yield rows, length[rows], xt @ x, (xt @ val[..., None])[..., 0]
        else:
            yield rows, length[rows], xt @ (x * (alpha * val)[..., None]), (xt @ np.where(there & (val > 0), 1 + alpha * val, 0)[..., None])[..., 0]


def solve_systems(counts: np.ndarray, g: np.ndarray, b: np.ndarray, reg: float, mode: str, gram: np.ndarray | None = None, steps: int = 3) -> np.ndarray:
    """Add the ridge of the mode and solve; ``gram`` is the Gram matrix of all fixed vectors, for implicit strengths."""
    rank = b.shape[1]
    ridge = reg * (counts if mode == "explicit_weighted" else np.ones(len(counts)))
    g = g + ridge[:, None, None] * np.eye(rank)
    if mode == "implicit":
        g = g + gram
    if mode == "nonnegative":
        return solve_nonnegative(g, b)
    return solve_approximate(g, b, steps) if mode == "approximate" else solve_spd(g, b)
