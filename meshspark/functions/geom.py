"""Exact integer geometry: SQL expressions for both engines, and numpy twins for the kernels.

Coordinates have 16 bits, so every determinant and separating-axis product fits a BIGINT; predicates are closed, without tolerances.
Elements are stored with positive orientation.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np

CORNERS = [(f"x{k}", f"y{k}", f"z{k}") for k in range(4)]
POINT = ("px", "py", "pz")
BOX_LOW, BOX_HIGH = ("xlo", "ylo", "zlo"), ("xhi", "yhi", "zhi")


def orient_sql(a, b, c, d) -> str:
    """Determinant of b-a, c-a, d-a: six times the signed volume."""
    u, v, w = ([f"({q}-{p})" for p, q in zip(a, e)] for e in (b, c, d))
    return f"({u[0]}*({v[1]}*{w[2]}-{v[2]}*{w[1]})-{u[1]}*({v[0]}*{w[2]}-{v[2]}*{w[0]})+{u[2]}*({v[0]}*{w[1]}-{v[1]}*{w[0]}))"


def contains_sql(p=POINT, corners=CORNERS) -> str:
    """The closed element holds the point; the box of the element comes first, so that scans can skip."""
    mbr = " AND ".join(f"{q} >= least({', '.join(c[i] for c in corners)}) AND {q} <= greatest({', '.join(c[i] for c in corners)})" for i, q in enumerate(p))
    faces = [orient_sql(*[p if j == s else corners[j] for j in range(4)]) for s in range(4)]
    return f"({mbr} AND " + " AND ".join(f"{f} >= 0" for f in faces) + ")"


def mbr_hits_sql(low=BOX_LOW, high=BOX_HIGH, corners=CORNERS) -> str:
    return " AND ".join(f"least({', '.join(c[i] for c in corners)}) <= {high[i]} AND greatest({', '.join(c[i] for c in corners)}) >= {low[i]}" for i in range(3))


def _minus(a, b):
    return [f"({p}-{q})" for p, q in zip(a, b)]


def _cross(u, v):
    return [f"({u[1]}*{v[2]}-{u[2]}*{v[1]})", f"({u[2]}*{v[0]}-{u[0]}*{v[2]})", f"({u[0]}*{v[1]}-{u[1]}*{v[0]})"]


def _apart_sql(axis, points, low, high) -> str:
    """The projections of the points and of the box on the axis have a gap; entries of the axis may be None for 0."""
    some = [i for i in range(3) if axis[i] is not None]
    along = [" + ".join(f"{axis[i]}*{p[i]}" for i in some) for p in points]
    least = " + ".join(f"least({axis[i]}*{low[i]}, {axis[i]}*{high[i]})" for i in some)
    most = " + ".join(f"greatest({axis[i]}*{low[i]}, {axis[i]}*{high[i]})" for i in some)
    return f"(greatest({', '.join(along)}) < {least} OR least({', '.join(along)}) > {most})"


def hits_box_sql(low=BOX_LOW, high=BOX_HIGH, corners=CORNERS) -> str:
    """The closed element and the closed box meet: no axis of boxes, face normals and edge products separates them."""
    apart = []
    for a, b, c in combinations(range(4), 3):
        apart.append(_apart_sql(_cross(_minus(corners[b], corners[a]), _minus(corners[c], corners[a])), corners, low, high))
    for a, b in combinations(range(4), 2):
        e = _minus(corners[b], corners[a])
        for axis in ([None, f"(-{e[2]})", e[1]], [e[2], None, f"(-{e[0]})"], [f"(-{e[1]})", e[0], None]):
            apart.append(_apart_sql(axis, corners, low, high))
    return f"({mbr_hits_sql(low, high, corners)} AND NOT (" + " OR ".join(apart) + "))"


def within_box_sql(low=BOX_LOW, high=BOX_HIGH, corners=CORNERS) -> str:
    return " AND ".join(f"least({', '.join(c[i] for c in corners)}) >= {low[i]} AND greatest({', '.join(c[i] for c in corners)}) <= {high[i]}" for i in range(3))


# numpy twins; t is (m, 4, 3) int64


def bary(t: np.ndarray, p: np.ndarray) -> np.ndarray:
    """(m, 4): determinants with each corner replaced by p; all are >= 0 where the element holds p.

    Their least one belongs to the face through which the segment from the centre to p leaves: seen from the centre, all four
    are equal, so the first plane crossed is that of the least.
    """
    r = t - np.asarray(p, np.int64).reshape(-1, 1, 3)
    a, b = _across(r[:, 2], r[:, 3]), _across(r[:, 0], r[:, 1])
    return np.stack([(r[:, 1] * a).sum(axis=1), -(r[:, 0] * a).sum(axis=1), (r[:, 3] * b).sum(axis=1), -(r[:, 2] * b).sum(axis=1)], axis=1)


def _across(u: np.ndarray, v: np.ndarray) -> np.ndarray:
    out = np.empty_like(u)
    for i, j, k in ((0, 1, 2), (1, 2, 0), (2, 0, 1)):
        out[..., i] = u[..., j] * v[..., k] - u[..., k] * v[..., j]
    return out


def _apart(axis: np.ndarray, points: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    along = np.einsum("mkd,mpd->mkp", axis, points)
    a, b = axis * low[:, None, :], axis * high[:, None, :]
    return ((along.max(axis=2) < np.minimum(a, b).sum(axis=2)) | (along.min(axis=2) > np.maximum(a, b).sum(axis=2))).any(axis=1)


def _hits(points: np.ndarray, normals, edges, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """normals and edges are functions of points; they are computed only where boxes meet and no corner lies in the box."""
    ok = ((points.min(axis=1) <= high) & (points.max(axis=1) >= low)).all(axis=1)
    some = np.flatnonzero(ok)
    open_ = ~((points[some] >= low[some, None]) & (points[some] <= high[some, None])).all(axis=2).any(axis=1)
    some = some[open_]
    if len(some):
        t = points[some]
        e = edges(t)
        zero = np.zeros(e.shape[:2], np.int64)
        prods = [np.stack(x, axis=2) for x in ((zero, -e[:, :, 2], e[:, :, 1]), (e[:, :, 2], zero, -e[:, :, 0]), (-e[:, :, 1], e[:, :, 0], zero))]
        ok[some] = ~_apart(np.concatenate([normals(t), *prods], axis=1), t, low[some], high[some])
    return ok


def hits_box(t: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    low, high = np.broadcast_to(low, (len(t), 3)), np.broadcast_to(high, (len(t), 3))
    normals = lambda t: np.stack([_across(t[:, b] - t[:, a], t[:, c] - t[:, a]) for a, b, c in combinations(range(4), 3)], axis=1)
    return _hits(t, normals, lambda t: np.stack([t[:, b] - t[:, a] for a, b in combinations(range(4), 2)], axis=1), low, high)


def face_hits_box(t: np.ndarray, slot: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """The face opposite corner `slot` of each element meets the box."""
    others = np.array([[j for j in range(4) if j != s] for s in range(4)])[slot]
    f = np.take_along_axis(t, others[:, :, None], axis=1)
    low, high = np.broadcast_to(low, (len(t), 3)), np.broadcast_to(high, (len(t), 3))
    return _hits(f, lambda f: _across(f[:, 1] - f[:, 0], f[:, 2] - f[:, 1])[:, None, :], lambda f: np.stack([f[:, 1] - f[:, 0], f[:, 2] - f[:, 1], f[:, 0] - f[:, 2]], axis=1), low, high)
