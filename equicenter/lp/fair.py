"""The fair-assignment linear program on weighted points, without a solver library.

Variables: how much of point u goes to center c, for pairs within the radius. Each point is placed whole; in each center
every group's amount lies between its lower and upper share of the center's total. Violations are allowed at a price, so
the program always has a solution and is feasible at this radius exactly if the least total violation is zero.

A primal-dual interior-point method (predictor and corrector) solves it. Point rows eliminate to a diagonal, which
leaves a dense system of 2 x centers x groups unknowns, independent of the number of points.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Weighted:
    """Weighted points against centers: dist (points x centers), member (points x groups, 0/1), weight (whole numbers)."""

    dist: np.ndarray
    member: np.ndarray
    weight: np.ndarray
    lower: np.ndarray
    upper: np.ndarray

    def coefficients(self) -> np.ndarray:
        """What a unit of each point adds to the upper and lower rows of the groups of the center that takes it."""
        return np.concatenate([self.member - self.upper, self.lower - self.member], axis=1)


@dataclass
class Merged:
    """Points of equal membership and equal reach are interchangeable; `of` names each point's class."""

    reach: np.ndarray
    member: np.ndarray
    weight: np.ndarray
    of: np.ndarray


def merge_equal(p: Weighted, radius: float) -> Merged:
    reach = p.dist <= radius
    key = np.concatenate([reach, p.member > 0], axis=1)
    packed = np.packbits(key, axis=1)
    _, first, of = np.unique(packed, axis=0, return_index=True, return_inverse=True)
    of = of.ravel()
    weight = np.zeros(len(first), np.int64)
    np.add.at(weight, of, p.weight)
    return Merged(reach[first], p.member[first], weight, of)


def components_ok(m: Merged, lower: np.ndarray, upper: np.ndarray) -> bool:
    """Necessary: within each connected part of the reach graph the groups' shares lie within the bounds."""
    if not m.reach.any(1).all():
        return False
    k = m.reach.shape[1]
    label = np.arange(k)
    for _ in range(k):
        least = np.where(m.reach, label, k).min(1)
        new = label.copy()
        np.minimum.at(new, np.nonzero(m.reach)[1], np.repeat(least, m.reach.sum(1)))
        if (new == label).all():
            break
        label = new
    part = label[m.reach.argmax(1)]
    for c in np.unique(part):
        rows = part == c
        total = m.weight[rows].sum()
        amount = m.weight[rows] @ m.member[rows]
        if (amount < lower * total * (1 - 1e-12)).any() or (amount > upper * total * (1 + 1e-12)).any():
            return False
    return True


def solve(reach: np.ndarray, a: np.ndarray, weight: np.ndarray, rounds: int = 80, tolerance: float = 1e-9, cost: np.ndarray | None = None) -> tuple[np.ndarray, float]:
    """(amounts, least total violation / total weight). `a`: coefficients of each point, see Weighted. `cost` of a unit of each pair,
    small against 1, the price of a unit of violation."""
    n, k = reach.shape
    g = a.shape[1]
    total = float(weight.sum())
    b = weight / total
    mask = reach.astype(float)

    def center_rows(z: np.ndarray) -> np.ndarray:
        return z.T @ a

    # z: amounts, s: slack, v: violation; y: prices of points, t: prices of center rows; zz, ss, vv: reduced costs
    z = mask * (b / reach.sum(1))[:, None] + (1 - mask)
    need = center_rows(z * mask)
    s, v = np.maximum(-need, 0) + 1.0 / k, np.maximum(need, 0) + 1.0 / k
    y, t = np.zeros(n), np.zeros((k, g))
    zz, ss, vv = np.ones((n, k)), np.ones((k, g)) * 0.5, np.ones((k, g)) * 0.5
    count = mask.sum() + 2 * k * g
    for _ in range(rounds):
        rp = b - (z * mask).sum(1)
        rc = -(center_rows(z * mask) + s - v)
        rz = ((0 if cost is None else cost) - (y[:, None] + a @ t.T) - zz) * mask
        rs, rv = -t - ss, 1 + t - vv
        mu = ((z * zz * mask).sum() + (s * ss).sum() + (v * vv).sum()) / count
        if mu < tolerance * 1e-2 and abs(rp).max() < tolerance and abs(rc).max() < tolerance:
            break
        dz, ds, dv = mask * z / zz, s / ss, v / vv
        point = dz.sum(1) + 1e-14
        e = (dz[:, :, None] * a[:, None, :]).reshape(n, k * g)
        block = np.einsum("uc,ug,uh->cgh", dz, a, a)
        m = -(e.T / point) @ e
        for c in range(k):
            m[c * g : c * g + g, c * g : c * g + g] += block[c]
        diag = (ds + dv).ravel()
        m[np.arange(k * g), np.arange(k * g)] += diag + 1e-12 * (1 + diag)
        try:
            factor = np.linalg.cholesky(m + 1e-13 * np.trace(m) / (k * g) * np.eye(k * g))
            system = lambda r: np.linalg.solve(factor.T, np.linalg.solve(factor, r))  # noqa: E731,B023
        except np.linalg.LinAlgError:
            inverse = np.linalg.pinv(m)
            system = lambda r: inverse @ r  # noqa: E731,B023

        def step(cz: np.ndarray, cs: np.ndarray, cv: np.ndarray):
            """Newton step for the complementarity targets c* (products wanted minus products had)."""
            hz, hs, hv = mask * (rz - cz / z), rs - cs / s, rv - cv / v  # noqa: B023
            p = rp + (dz * hz).sum(1)  # noqa: B023
            c = rc + center_rows(dz * hz) + ds * hs - dv * hv  # noqa: B023
            dt = system(c.ravel() - e.T @ (p / point)).reshape(k, g)  # noqa: B023
            dy = (p - e @ dt.ravel()) / point  # noqa: B023
            gz = mask * ((dy[:, None] + a @ dt.T) - hz)
            gs, gv = dt - hs, -dt - hv
            sz, s_s, sv = dz * gz, ds * gs, dv * gv  # noqa: B023
            return sz, s_s, sv, dy, dt, mask * (cz - zz * sz) / z, (cs - ss * s_s) / s, (cv - vv * sv) / v  # noqa: B023

        def longest(pairs) -> float:
            best = 1.0
            for x, dx in pairs:
                neg = dx < 0
                if neg.any():
                    best = min(best, float((-x[neg] / dx[neg]).min()))
            return best

        aff = step(-z * zz, -s * ss, -v * vv)
        ap = longest(((z, aff[0]), (s, aff[1]), (v, aff[2])))
        ad = longest(((zz, aff[5]), (ss, aff[6]), (vv, aff[7])))
        after = (((z + ap * aff[0]) * (zz + ad * aff[5]) * mask).sum() + ((s + ap * aff[1]) * (ss + ad * aff[6])).sum() + ((v + ap * aff[2]) * (vv + ad * aff[7])).sum()) / count
        aim = mu * (max(after, 0) / mu) ** 3
        fin = step(aim - z * zz - aff[0] * aff[5], aim - s * ss - aff[1] * aff[6], aim - v * vv - aff[2] * aff[7])
        ap = 0.995 * longest(((z, fin[0]), (s, fin[1]), (v, fin[2])))
        ad = 0.995 * longest(((zz, fin[5]), (ss, fin[6]), (vv, fin[7])))
        z, s, v = z + ap * fin[0], s + ap * fin[1], v + ap * fin[2]
        y, t = y + ad * fin[3], t + ad * fin[4]
        zz, ss, vv = zz + ad * fin[5], ss + ad * fin[6], vv + ad * fin[7]
    z = z * mask
    z *= (weight / np.maximum(z.sum(1), 1e-300))[:, None]
    return z, violation(z, a) / total


def violation(z: np.ndarray, a: np.ndarray) -> float:
    """Total by which the center rows are exceeded."""
    return float(np.maximum(z.T @ a, 0).sum())


@dataclass
class Report:
    programs: int = 0
    variables: int = 0
    rows: int = 0
    merged_variables: int = 0


def fractional(p: Weighted, radius: float, report: Report | None = None, tolerance: float = 1e-6) -> tuple[np.ndarray, Merged] | None:
    """Amounts of the classes of merged points (and the classes), or None if the radius is too small."""
    m = merge_equal(p, radius)
    if report:
        report.variables = max(report.variables, int((p.dist <= radius).sum()))
        report.rows = max(report.rows, len(p.weight) + 2 * p.dist.shape[1] * p.member.shape[1])
    if not components_ok(m, p.lower, p.upper):
        return None
    a = np.concatenate([m.member - p.upper, p.lower - m.member], axis=1)
    if report:
        report.programs += 1
        report.merged_variables = max(report.merged_variables, int(m.reach.sum()))
    z, excess = solve(m.reach, a, m.weight)
    return (z, m) if excess <= tolerance else None


def nearer(p: Weighted, radius: float, tolerance: float = 1e-6, scale: float = 1e-3) -> tuple[np.ndarray, Merged] | None:
    """Amounts at a radius that works, of small total distance: distances are a second price, low enough that no bound is given up for
    them. Points are not merged, as they differ in distance. None if it does not get within the tolerance."""
    m = Merged(p.dist <= radius, p.member, p.weight, np.arange(len(p.weight)))
    z, excess = solve(m.reach, np.concatenate([m.member - p.upper, p.lower - m.member], axis=1), m.weight, cost=scale * p.dist / max(radius, 1e-300))
    return (z, m) if excess <= tolerance else None


def smallest_radius(p: Weighted, report: Report | None = None, at_least: float = 0.0) -> tuple[float, np.ndarray, Merged]:
    """Binary search over the distances between points and centers; a larger radius only adds pairs."""
    radii = np.unique(np.append(p.dist[p.dist >= at_least], at_least))
    radii = radii[radii >= p.dist.min(1).max(initial=0)]
    if not len(radii):
        radii = np.array([p.dist.min(1).max(initial=0)])
    low, high, best = 0, len(radii) - 1, None
    while low <= high:
        mid = (low + high) // 2
        found = fractional(p, radii[mid], report)
        if found:
            best, high = (float(radii[mid]), *found), mid - 1
        else:
            low = mid + 1
    if best is None:
        from equicenter.functions.bounds import Infeasible

        raise Infeasible("no radius allows a fair assignment to these centers")
    return best
