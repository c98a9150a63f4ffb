"""From fractional to whole amounts: by a bounded flow (disjoint groups) or by iterative rounding (any memberships)."""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass, field

import numpy as np

SNAP = 1e-7


@dataclass
class Residual:
    """What is left above the whole parts: amounts in [0, 1) per pair, what each point still has to place."""

    whole: np.ndarray
    part: np.ndarray
    left: np.ndarray


def residual(z: np.ndarray, weight: np.ndarray) -> Residual:
    whole = np.floor(z + SNAP + 1e-14 * z).astype(np.int64)
    over = whole.sum(1) - weight
    for u in np.flatnonzero(over > 0):  # snapping may not place more than there is
        for c in np.argsort(z[u] - whole[u])[: over[u]]:
            whole[u, c] -= 1
    part = np.clip(z - whole, 0, 1)
    part[part < SNAP] = 0
    left = weight - whole.sum(1)
    scale = left / np.maximum(part.sum(1), 1e-300)
    part = np.minimum(1, part * np.where(part.sum(1) > 0, scale, 0)[:, None])
    return Residual(whole, part, left)


def span(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    near = np.round(x)
    close = abs(x - near) < 1e-6
    return np.where(close, near, np.floor(x)).astype(int), np.where(close, near, np.ceil(x)).astype(int)


class Flow:
    """Largest flow by levels and blocking paths (no recursion)."""

    def __init__(self, nodes: int):
        self.out: list[list[int]] = [[] for _ in range(nodes)]
        self.to: list[int] = []
        self.room: list[int] = []

    def edge(self, a: int, b: int, room: int) -> int:
        for x, y, r in ((a, b, room), (b, a, 0)):
            self.out[x].append(len(self.to))
            self.to.append(y)
            self.room.append(r)
        return len(self.to) - 2

    def most(self, s: int, t: int) -> int:
        total = 0
        while True:
            level = [-1] * len(self.out)
            level[s], queue = 0, deque([s])
            while queue:
                x = queue.popleft()
                for e in self.out[x]:
                    if self.room[e] and level[self.to[e]] < 0:
                        level[self.to[e]] = level[x] + 1
                        queue.append(self.to[e])
            if level[t] < 0:
                return total
            at, path, x = [0] * len(self.out), [], s
            while True:
                if x == t:
                    push = min(self.room[e] for e in path)
                    for e in path:
                        self.room[e] -= push
                        self.room[e ^ 1] += push
                    total += push
                    cut = next(i for i, e in enumerate(path) if not self.room[e])
                    x, path = self.to[path[cut] ^ 1], path[:cut]
                    continue
                out = self.out[x]
                while at[x] < len(out) and not (self.room[out[at[x]]] and level[self.to[out[at[x]]]] == level[x] + 1):
                    at[x] += 1
                if at[x] < len(out):
                    path.append(out[at[x]])
                    x = self.to[path[-1]]
                elif path:
                    e = path.pop()
                    x = self.to[e ^ 1]
                    at[x] += 1
                else:
                    break


def round_flow(r: Residual, member: np.ndarray, widen: int = 0) -> np.ndarray:
    """Whole amounts such that each center's total and each of its groups stays at the floor or ceiling of its fraction.

    With disjoint groups the constraints are two nested families, so a whole solution exists: point -> center and group ->
    center -> sink. Each cluster total and each group amount moves by less than one, so bounds are exceeded by less than two."""
    n, k = r.part.shape
    group = member.argmax(1)
    if (member.sum(1) != 1).any():
        raise ValueError("groups overlap: use iterative rounding")
    g = member.shape[1]
    amounts = np.stack([r.part[group == j].sum(0) if (group == j).any() else np.zeros(k) for j in range(g)], axis=1)
    low_g, high_g = span(amounts)
    low_c, high_c = span(amounts.sum(1))
    low_g, low_c = np.maximum(0, low_g - widen), np.maximum(0, low_c - widen)
    high_g, high_c = high_g + widen, high_c + widen
    node = lambda c, j: n + c * g + j
    center = lambda c: n + k * g + c
    s, t, ss, tt = range(n + k * g + k, n + k * g + k + 4)
    f, extra = Flow(n + k * g + k + 4), np.zeros(n + k * g + k + 2, int)

    def bounded(a: int, b: int, low: int, high: int) -> None:
        if high > low:
            f.edge(a, b, high - low)
        extra[b] += low
        extra[a] -= low

    for u in np.flatnonzero(r.left):
        bounded(s, int(u), int(r.left[u]), int(r.left[u]))
    pairs = [(int(u), int(c), f.edge(int(u), node(int(c), int(group[u])), 1)) for u, c in zip(*np.nonzero(r.part > 0))]
    for c in range(k):
        for j in range(g):
            bounded(node(c, j), center(c), int(low_g[c, j]), int(high_g[c, j]))
        bounded(center(c), t, int(low_c[c]), int(high_c[c]))
    f.edge(t, s, int(r.left.sum()) + 1)
    for x, more in enumerate(extra):
        if more > 0:
            f.edge(ss, x, int(more))
        elif more < 0:
            f.edge(x, tt, int(-more))
    if f.most(ss, tt) < extra[extra > 0].sum():
        if widen > 2:
            raise RuntimeError("no whole solution near this fraction")
        return round_flow(r, member, widen + 1)  # a total beside a whole number was snapped the wrong way
    out = r.whole.copy()
    for u, c, e in pairs:
        out[u, c] += 1 - f.room[e]
    return out


@dataclass
class _Polytope:
    """Residual constraints on the fractional pairs: rows of 0/1 with a range each; point rows are equalities."""

    rows: np.ndarray
    low: np.ndarray
    high: np.ndarray
    fixed: np.ndarray = field(default=None)


def _vertex(x: np.ndarray, p: _Polytope, eps: float = 1e-9) -> np.ndarray:
    """Move within the polytope until the fractional entries are determined by tight rows."""
    while True:
        free = np.flatnonzero((x > eps) & (x < 1 - eps))
        if not len(free):
            return x
        moved = False
        size = 24
        while True:
            pick = free[:size]
            touched = np.flatnonzero(p.rows[:, pick].any(1))
            value = p.rows[touched] @ x
            tight = touched[(value - p.low[touched] < eps) | (p.high[touched] - value < eps)]
            _, sing, vt = np.linalg.svd(p.rows[np.ix_(tight, pick)]) if len(tight) else (None, np.empty(0), np.eye(len(pick)))
            rank = int((sing > 1e-9).sum())
            if rank < len(pick):
                d = np.zeros(len(x))
                d[pick] = vt[-1]
                d[abs(d) < 1e-12] = 0
                dr = p.rows @ d
                val = p.rows @ x
                with np.errstate(divide="ignore", invalid="ignore"):
                    steps = np.concatenate([
                        np.where(d > 0, (1 - x) / d, np.where(d < 0, -x / d, np.inf)),
                        np.where(dr > eps, (p.high - val) / dr, np.where(dr < -eps, (p.low - val) / dr, np.inf)),
                    ])
                x = np.clip(x + max(0.0, steps.min()) * d, 0, 1)
                x[x < eps], x[x > 1 - eps] = 0, 1
                moved = True
                break
            if size >= len(free):
                break
            size *= 2
        if not moved:
            return x


def round_iterative(r: Residual, member: np.ndarray) -> np.ndarray:
    """Repeat: go to a vertex; keep what became 0 or 1; stop bounding a center (or a group in a center) on which at most three
    fractional pairs are left. Works with overlapping groups."""
    us, cs = np.nonzero(r.part > 0)
    out = r.whole.copy()
    if not len(us):
        return out
    n, k = r.part.shape
    g = member.shape[1]
    x = r.part[us, cs].copy()
    points = np.unique(us)
    rows = [(us == u) for u in points] + [(cs == c) for c in range(k)] + [(cs == c) & (member[us, j] > 0) for c in range(k) for j in range(g)]
    rows = np.array(rows, float)
    low, high = span(rows @ x)
    low[: len(points)] = high[: len(points)] = r.left[points]
    p = _Polytope(rows, low.astype(float), high.astype(float))
    droppable = np.arange(len(rows)) >= len(points)
    while True:
        x = _vertex(x, p)
        free = (x > 0) & (x < 1)
        if not free.any():
            break
        on = p.rows[:, free].sum(1)
        drop = droppable & (on <= 3)
        if not drop[np.isfinite(p.low)].any() and not (drop & (on > 0)).any():  # numerically stuck: release the row with the fewest
            rest = np.flatnonzero(droppable & (on > 0))
            drop = np.zeros(len(rows), bool)
            drop[rest[np.argmin(on[rest])]] = True
        keep = ~drop
        p = _Polytope(p.rows[keep], p.low[keep], p.high[keep])
        rows, droppable = p.rows, droppable[keep]
    np.add.at(out, (us, cs), np.round(x).astype(np.int64))
    return out
