"""Exact cells in numpy: polar edges, envelopes, conics, hulls, enclosing circles."""

from __future__ import annotations

import functools

import numpy as np

from nnscope.sources.schema import DOMAIN, Domain

TURN = 2 * np.pi
#: Owners of the four sides of the domain.
SIDES = (-1, -2, -3, -4)


def polar(i, others: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Triples ``(a, b, k)`` of the edges of ``i`` against ``others`` (rows x, y, r), and which rows have one.

    In direction phi from the centre the edge lies at ``1 / (a cos + b sin - k)`` where that is positive.
    """
    d = others[:, :2] - np.asarray(i[:2])
    s = others[:, 2] + i[2]
    square = np.einsum("ij,ij->i", d, d)
    has = np.sqrt(square) > s
    q = (square - s * s)[has]
    return np.column_stack((2 * d[has, 0] / q, 2 * d[has, 1] / q, 2 * s[has] / q)), np.flatnonzero(has)


def sides(i, domain: Domain = DOMAIN) -> np.ndarray:
    """Triples of the domain's sides: right, left, top, bottom."""
    eps = 1e-9 * domain.side
    right, left = max(domain.x0 + domain.side - i[0], eps), max(i[0] - domain.x0, eps)
    top, bottom = max(domain.y0 + domain.side - i[1], eps), max(i[1] - domain.y0, eps)
    return np.array([[1 / right, 0, 0], [-1 / left, 0, 0], [0, 1 / top, 0], [0, -1 / bottom, 0]])


def heights(t: np.ndarray, phi: np.ndarray) -> np.ndarray:
    """``1 / rho`` of every triple (rows) in every direction (columns)."""
    return t[:, :1] * np.cos(phi) + t[:, 1:2] * np.sin(phi) - t[:, 2:]


def polar_meet(p, q) -> np.ndarray:
    """Directions, at most two, in which two edges round one focus lie equally far."""
    a, b, k = np.asarray(p) - np.asarray(q)
    size = np.hypot(a, b)
    if size == 0 or abs(k) > size:
        return np.zeros(0)
    turn, half = np.arctan2(b, a), np.arccos(np.clip(k / size, -1, 1))
    return np.mod([turn + half, turn - half], TURN)


def conic_of(t) -> np.ndarray:
    """Coefficients A..F of the conic through the edge of a triple, the focus at the origin.

    From ``1 / rho = a cos + b sin - k``: ``(a x + b y - 1)^2 = k^2 (x^2 + y^2)``.
    """
    a, b, k = t
    return np.array([a * a - k * k, 2 * a * b, b * b - k * k, -2 * a, -2 * b, 1.0])


def _matrix(c) -> np.ndarray:
    a, b, d, e, f, g = c
    return np.array([[a, b / 2, e / 2], [b / 2, d, f / 2], [e / 2, f / 2, g]])


def conic_meet(c1, c2) -> np.ndarray:
    """Points, at most four, shared by two conics: a degenerate member of their pencil is a pair of lines, and these meet the first."""
    m1, m2 = _matrix(c1), _matrix(c2)
    m1, m2 = m1 / np.abs(m1).max(), m2 / np.abs(m2).max()
    at = np.array([0.0, 1.0, -1.0, 2.0])
    cubic = np.polyfit(at, [np.linalg.det(m1 + x * m2) for x in at], 3)
    roots = np.roots(cubic) if np.abs(cubic[0]) > 1e-300 else np.roots(cubic[1:])
    found: list[np.ndarray] = []
    for root in [r.real for r in roots if abs(r.imag) <= 1e-6 * max(1, abs(r))]:
        for line in _lines(m1 + root * m2):
            found += _on_line(m1, line)
    return np.array(found).reshape(-1, 2)


def _lines(m: np.ndarray) -> list[np.ndarray]:
    """The two real lines of a degenerate conic, none if they are not real."""
    values, vectors = np.linalg.eigh(m)
    order = np.argsort(-np.abs(values))
    p, q = values[order[:2]]
    if p * q > 1e-12 * p * p:
        return []
    u, v = vectors[:, order[0]] * np.sqrt(abs(p)), vectors[:, order[1]] * np.sqrt(abs(q))
    return [u + v, u - v]


def _on_line(m: np.ndarray, line: np.ndarray) -> list[np.ndarray]:
    """Points of a conic on a line ``u x + v y + w = 0``."""
    n = np.hypot(line[0], line[1])
    if n < 1e-300:
        return []
    base, way = -line[2] * line[:2] / (n * n), np.array([-line[1], line[0]]) / n
    p, d = np.array([*base, 1.0]), np.array([*way, 0.0])
    a, b, c = d @ m @ d, 2 * d @ m @ p, p @ m @ p
    if abs(a) < 1e-14 * max(abs(b), 1e-300):
        return [base - c / b * way] if b else []
    disc = b * b - 4 * a * c
    if disc < -1e-9 * b * b:
        return []
    root = np.sqrt(max(disc, 0))
    return [base + (-b + s * root) / (2 * a) * way for s in (1, -1)]


def pencil_meet(p, q) -> np.ndarray:
    """``polar_meet`` by conics: points of the wrong branch, where the heights are not both positive, are discarded.

    A straight edge has a double line as its conic and meets the other one
    directly. Directions are polished by Newton steps, as the pencil of two
    nearly equal conics is ill-conditioned.
    """
    scale = max(np.hypot(p[0], p[1]), np.hypot(q[0], q[1])) or 1.0
    a, b = np.asarray(p) / scale, np.asarray(q) / scale
    if a[2] == 0 or b[2] == 0:
        line, other = (a, b) if a[2] == 0 else (b, a)
        pts = np.array(_on_line(_matrix(conic_of(other)), np.array([line[0], line[1], -1.0])) if other[2] else _cross(a, b)).reshape(-1, 2)
    else:
        pts = conic_meet(conic_of(a), conic_of(b))
    phi = np.mod(np.arctan2(pts[:, 1], pts[:, 0]), TURN)
    d = a - b
    for _ in range(4):
        f, slope = d[0] * np.cos(phi) + d[1] * np.sin(phi) - d[2], d[1] * np.cos(phi) - d[0] * np.sin(phi)
        phi = phi - np.where(np.abs(slope) > 1e-12, f / np.where(slope == 0, 1, slope), 0)
    phi = np.mod(phi, TURN)
    h = heights(np.array([a, b]), phi)
    phi = np.sort(phi[(np.abs(h[0] - h[1]) < 1e-9 * np.abs(h).max(axis=0, initial=1.0)) & (h[0] > 0)])
    return phi[np.append(True, np.diff(phi) > 1e-9)] if len(phi) else phi


def _cross(a, b) -> list[np.ndarray]:
    d = a[0] * b[1] - a[1] * b[0]
    return [np.array([(b[1] - a[1]) / d, (a[0] - b[0]) / d])] if d else []


#: Directions that bound an envelope before it is followed, the sectors in which it is, and how far (as an angle) an arc's owner is looked at beyond its begin.
STEPS, SECTORS, AHEAD = 32, 8, 1e-8
#: Edges that are taken at once, and those that are bounded at once.
EDGES_AT_ONCE, ROWS_AT_ONCE = 60_000, 6_000


def _least(e: np.ndarray, k: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Lower bounds of the envelopes (rows of ``e`` from each of ``starts`` on) in every step.

    Where an edge's ``1 / rho`` is positive it is concave, so within a step it is at least its lesser end.
    """
    h = e - k[:, None]
    return np.maximum.reduceat(np.minimum(h[:, :-1], h[:, 1:]), starts, axis=0)


def _first_of(marked: np.ndarray, of: np.ndarray) -> np.ndarray:
    """The first marked row of each group; ``of`` ascends."""
    at = np.flatnonzero(marked)
    return at[np.append(True, np.diff(of[at]) != 0)] if len(at) else at


def _uppers(t: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Upper envelopes of groups of triples: ``(group, from, to, row)`` of all arcs, by group and angle.

    ``of`` numbers the groups from 0 on without gaps and ascends; somewhere in every step an edge of each group is
    positive. A row that is nowhere above the lower bound of its group is on no arc. Along what remains in each of
    ``SECTORS`` all groups are followed at once: from one arc to the first row that rises above it.
    """
    starts = np.flatnonzero(np.append(True, np.diff(of) != 0))
    turns, parts = _turns(STEPS), []
    for p in parts_of(np.append(starts, len(t)), ROWS_AT_ONCE):
        a, b = starts[p.start], starts[p.stop] if p.stop < len(starts) else len(t)
        e, k = t[a:b, :2] @ turns[:, :2].T, t[a:b, 2:]
        least = _least(e, k[:, 0], starts[p] - a) * (1 - 1e-12)
        # Between two directions a step apart a cosine exceeds the greater of them by no more than this.
        e = np.maximum(e[:, :-1], e[:, 1:])
        e *= (1 + 1e-12) / np.cos(TURN / STEPS / 2)
        e -= k
        row, sector = np.nonzero((e >= least[of[a:b] - p.start]).reshape(b - a, SECTORS, -1).any(axis=2))
        parts.append((row + a, of[row + a] * SECTORS + sector))
    row, group = map(np.concatenate, zip(*parts))
    by = np.argsort(group, kind="stable")
    row, group = row[by], group[by]
    u, v, w = t[row].T
    begin = np.flatnonzero(np.append(True, np.diff(group) != 0))
    size = np.diff(np.append(begin, len(group)))
    open_ = np.arange(len(starts) * SECTORS)  # each has a row, the one of its lower bound
    phi, stop = open_ % SECTORS * (TURN / SECTORS), (open_ % SECTORS + 1) * (TURN / SECTORS)
    soon = np.repeat(phi + AHEAD, size)
    h = u * np.cos(soon) + v * np.sin(soon) - w
    now = row[_first_of(h == np.repeat(np.maximum.reduceat(h, begin), size), group)]
    parts = []
    while len(open_):
        place = np.repeat(np.arange(len(open_)), size)
        on = t[now]
        du, dv, dw = u - on[place, 0], v - on[place, 1], w - on[place, 2]
        square = du * du + dv * dv
        root = square - dw * dw
        rises = (square > 0) & (root >= 0)
        root = np.sqrt(np.where(rises, root, 0))
        at = np.arctan2(dv * dw - du * root, du * dw + dv * root)
        at = np.where(at < 0, at + TURN, at)
        at[~rises | (at <= phi[place] + AHEAD / 10)] = np.inf
        first = np.minimum.reduceat(at, begin)
        ends = first >= stop
        parts.append((open_, phi, now))
        # Of rows that rise at the same place the one that is highest soon after.
        same = np.flatnonzero((at <= (first + AHEAD / 10)[place]) & ~ends[place])
        if not len(same):
            break
        p = place[same]
        soon = first[p] + AHEAD
        h = u[same] * np.cos(soon) + v[same] * np.sin(soon) - w[same]
        lead = np.flatnonzero(np.append(True, np.diff(p) != 0))
        now = row[same[_first_of(h == np.repeat(np.maximum.reduceat(h, lead), np.diff(np.append(lead, len(h)))), p)]]
        stay, goes = ~ends[place], ~ends
        row, u, v, w = row[stay], u[stay], v[stay], w[stay]
        open_, phi, stop, size = open_[goes], first[goes], stop[goes], size[goes]
        begin = np.cumsum(size) - size
    of, lo, row = map(np.concatenate, zip(*parts))
    by = np.argsort(of, kind="stable")
    of, lo, row = of[by] // SECTORS, lo[by], row[by]
    new = np.append(True, (np.diff(of) != 0) | (np.diff(row) != 0))  # an arc over the border of sectors is one
    of, lo, row = of[new], lo[new], row[new]
    return of, lo, np.where(np.append(np.diff(of) != 0, True), TURN, np.append(lo[1:], TURN)), row


def upper(t: np.ndarray) -> list[tuple[float, float, int]]:
    """Upper envelope of triples: arcs ``(from, to, row)`` round the turn."""
    _, a, b, row = _uppers(t, np.zeros(len(t), int))
    return list(zip(a.tolist(), b.tolist(), row.tolist()))


def edges(objects: np.ndarray, begin: np.ndarray, others: np.ndarray, domain: Domain = DOMAIN) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Triples of the edges of ``objects`` (rows x, y, r) against ``others[begin[i] : begin[i + 1]]`` each, the domain's sides last.

    Gives the triples, the object of each and its owner, a row of ``others`` or a side.
    """
    n = len(objects)
    of = np.repeat(np.arange(n), np.diff(begin))
    d, s = others[:, :2] - objects[of, :2], others[:, 2] + objects[of, 2]
    square = d[:, 0] * d[:, 0] + d[:, 1] * d[:, 1]
    has = np.flatnonzero(np.sqrt(square) > s)
    d, s, q = d[has], s[has], (square[has] - s[has] * s[has])
    eps, zero = 1e-9 * domain.side, np.zeros(n)
    right, left = 1 / np.maximum(domain.x0 + domain.side - objects[:, 0], eps), -1 / np.maximum(objects[:, 0] - domain.x0, eps)
    top, bottom = 1 / np.maximum(domain.y0 + domain.side - objects[:, 1], eps), -1 / np.maximum(objects[:, 1] - domain.y0, eps)
    border = np.stack((right, zero, zero, left, zero, zero, zero, top, zero, zero, bottom, zero), axis=1).reshape(-1, 3)
    t = np.concatenate((np.column_stack((2 * d[:, 0] / q, 2 * d[:, 1] / q, 2 * s / q)), border))
    of, owner = np.concatenate((of[has], np.repeat(np.arange(n), 4))), np.concatenate((has, np.tile(SIDES, n)))
    by = np.argsort(of, kind="stable")
    return t[by], of[by], owner[by]


class Arcs:
    """Arcs of many cells: ``of`` (the cell), ``lo``, ``hi``, ``owner`` and the owner's triple ``t``, by cell and angle."""

    def __init__(self, of: np.ndarray, lo: np.ndarray, hi: np.ndarray, owner: np.ndarray, t: np.ndarray):
        self.of, self.lo, self.hi, self.owner, self.t = of, lo, hi, owner, t
        self.first = np.flatnonzero(np.append(True, np.diff(of) != 0)) if len(of) else np.zeros(0, int)
        self.n = np.diff(np.append(self.first, len(of)))

    def corners(self, objects: np.ndarray) -> np.ndarray:
        """``corners`` of all cells, one a row of the arcs."""
        before = np.arange(len(self.of)) - 1
        before[self.first] = self.first + self.n - 1
        c, s = np.cos(self.lo), np.sin(self.lo)
        h = np.maximum(*(t[:, 0] * c + t[:, 1] * s - t[:, 2] for t in (self.t[before], self.t)))
        return np.column_stack((objects[self.of, 0] + c / h, objects[self.of, 1] + s / h))

    def reach(self, objects: np.ndarray) -> np.ndarray:
        """The farthest point of each cell."""
        v = self.corners(objects)
        return np.maximum.reduceat(np.hypot(v[:, 0] - objects[self.of, 0], v[:, 1] - objects[self.of, 1]), self.first) if len(v) else np.zeros(0)

    def areas(self, steps: int = 720) -> np.ndarray:
        """``area`` of each cell."""
        phi = (np.arange(steps) + 0.5) * (TURN / steps)
        out = np.zeros(len(self.first))
        for at in range(0, len(out), 200):
            first, n = self.first[at : at + 200], self.n[at : at + 200]
            rows = slice(first[0], first[-1] + n[-1])
            begin = np.searchsorted(phi, self.lo[rows]) + np.repeat(np.arange(len(first)) * steps, n)
            t = np.repeat(self.t[rows], np.diff(np.append(begin, len(first) * steps)), axis=0).reshape(len(first), steps, 3)
            out[at : at + 200] = ((1 / (t[:, :, 0] * np.cos(phi) + t[:, :, 1] * np.sin(phi) - t[:, :, 2])) ** 2).sum(axis=1) / 2 * TURN / steps
        return out


def parts_of(begin: np.ndarray, most: int = EDGES_AT_ONCE) -> list[slice]:
    """Objects in runs of about ``most`` candidates, one object at least."""
    size = np.diff(begin) + 4
    cuts = np.flatnonzero(np.diff((np.cumsum(size) - size) // most)) + 1
    ends = [0, *cuts.tolist(), len(size)]
    return [slice(a, b) for a, b in zip(ends, ends[1:]) if b > a]


def envelopes(objects: np.ndarray, begin: np.ndarray, others: np.ndarray, domain: Domain = DOMAIN) -> Arcs:
    """``cell`` of many objects at once; owners are rows of ``others`` or sides."""
    parts = [(np.zeros(0, int), np.zeros(0), np.zeros(0), np.zeros(0, int), np.zeros((0, 3)))]
    for p in parts_of(begin):
        b = begin[p.start : p.stop + 1]
        t, of, owner = edges(objects[p], b - b[0], others[b[0] : b[-1]], domain)
        group, lo, hi, row = _uppers(t, of)
        who = owner[row]
        parts.append((group + p.start, lo, hi, np.where(who >= 0, who + b[0], who), t[row]))
    return Arcs(*map(np.concatenate, zip(*parts)))


def outlines(objects: np.ndarray, begin: np.ndarray, others: np.ndarray, domain: Domain = DOMAIN, steps: int = 32) -> np.ndarray:
    """``outline`` of many objects: corners by object and step."""
    turns, out = _turns(steps), np.zeros((len(objects), steps, 2))
    for p in parts_of(begin, ROWS_AT_ONCE):
        b = begin[p.start : p.stop + 1]
        t, of, _ = edges(objects[p], b - b[0], others[b[0] : b[-1]], domain)
        rho = 1 / _least(t[:, :2] @ turns[:, :2].T, t[:, 2], np.flatnonzero(np.append(True, np.diff(of) != 0)))
        far = np.maximum(rho, np.roll(rho, 1, axis=1)) / np.cos(TURN / steps / 2)
        out[p] = objects[p, None, :2] + far[:, :, None] * turns[:-1, :2]
    return out


def cell(i, others: np.ndarray, domain: Domain = DOMAIN):
    """Arcs ``(from, to, owner, a, b, k)`` of the exact cell of ``i``; an owner is a row of ``others`` or a side of the domain."""
    t, rows = polar(i, others) if len(others) else (np.zeros((0, 3)), np.zeros(0, int))
    everything = np.vstack((t, sides(i, domain)))
    owners = np.concatenate((rows, SIDES))
    return [(a, b, int(owners[k]), *map(float, everything[k])) for a, b, k in upper(everything)]


def clipped_cell(i, others: np.ndarray, domain: Domain = DOMAIN, solver: str = "focal"):
    """The same cell by subtracting one zone after another from the domain."""
    meet = {"focal": polar_meet, "pencil": pencil_meet}[solver]
    base = sides(i, domain)
    arcs = [(a, b, SIDES[k], base[k]) for a, b, k in upper(base)]
    t, rows = polar(i, others) if len(others) else (np.zeros((0, 3)), [])
    for new, row in zip(t, rows):
        out = []
        for a, b, owner, old in arcs:
            cuts = [a, *sorted(x for x in meet(new, old) if a < x < b), b]
            for lo, hi in zip(cuts, cuts[1:]):
                h = heights(np.array([new, old]), np.array([(lo + hi) / 2]))[:, 0]
                who, of = (int(row), new) if h[0] > h[1] else (owner, old)
                if out and out[-1][2] == who:
                    out[-1] = (out[-1][0], hi, who, of)
                else:
                    out.append((lo, hi, who, of))
        arcs = out
    return [(a, b, owner, *map(float, of)) for a, b, owner, of in arcs]


def reach_at(arcs, phi: np.ndarray) -> np.ndarray:
    """Distance from the centre to the border of a cell in each direction."""
    starts = np.array([a[0] for a in arcs])
    k = np.searchsorted(starts, phi, side="right") - 1
    t = np.array([a[3:6] for a in arcs])[k]
    return 1 / (t[:, 0] * np.cos(phi) + t[:, 1] * np.sin(phi) - t[:, 2])


def corners(i, arcs) -> np.ndarray:
    """Vertices of a cell; arcs bulge inwards, so they carry its farthest point and its hull."""
    phi = np.array([a[0] for a in arcs if len(arcs) > 1] or [0.0])
    before = np.array([arcs[k - 1][3:6] for k in range(len(phi))])
    here = np.array([a[3:6] for a in arcs])[: len(phi)]
    h = np.maximum((before[:, 0] * np.cos(phi) + before[:, 1] * np.sin(phi) - before[:, 2]), (here[:, 0] * np.cos(phi) + here[:, 1] * np.sin(phi) - here[:, 2]))
    return np.column_stack((i[0] + np.cos(phi) / h, i[1] + np.sin(phi) / h))


@functools.lru_cache
def _turns(steps: int) -> np.ndarray:
    """Rows ``(cos, sin, -1)`` of directions a step apart; the first comes once more at the end."""
    phi = np.append(np.arange(steps), 0) * (TURN / steps)
    return np.column_stack((np.cos(phi), np.sin(phi), np.full(steps + 1, -1.0)))


def outline(i, others: np.ndarray, domain: Domain = DOMAIN, steps: int = 32) -> np.ndarray:
    """Corners of a polygon round the cell of ``i``, from far fewer steps than the cell itself.

    Where an edge's ``1 / rho`` is positive it is concave, so within a step it
    is at least its lesser end; the best edge so bounds the reach in a step, and
    corners lie where the tangents of these circles meet.
    """
    t = np.concatenate((polar(i, others)[0], sides(i, domain))) if len(others) else sides(i, domain)
    turns = _turns(steps)
    h = turns @ t.T
    rho = 1 / np.minimum(h[:-1], h[1:]).max(axis=1)
    far = np.maximum(rho, np.concatenate((rho[-1:], rho[:-1]))) / np.cos(TURN / steps / 2)
    return np.asarray(i[:2]) + far[:, None] * turns[:-1, :2]


def area(arcs, steps: int = 720) -> float:
    phi = (np.arange(steps) + 0.5) * (TURN / steps)
    return float((reach_at(arcs, phi) ** 2).sum() / 2 * TURN / steps)


def hull(points: np.ndarray) -> np.ndarray:
    """Convex hull, counter-clockwise."""
    pts = np.unique(np.asarray(points, float), axis=0)
    if len(pts) < 3:
        return pts

    def half(rows):
        out: list[np.ndarray] = []
        for p in rows:
            while len(out) > 1:
                u, v = out[-1] - out[-2], p - out[-2]
                if u[0] * v[1] - u[1] * v[0] > 0:
                    break
                out.pop()
            out.append(p)
        return out[:-1]

    return np.array(half(pts) + half(pts[::-1]))


def enclosing_circle(points: np.ndarray) -> tuple[float, float, float]:
    """Smallest circle round the points (moves to front what lies outside; expected linear time)."""
    p = hull(points)

    def through(b):
        if len(b) == 0:
            return 0.0, 0.0, -1.0
        if len(b) == 1:
            return b[0][0], b[0][1], 0.0
        if len(b) == 2:
            c = (b[0] + b[1]) / 2
            return c[0], c[1], float(np.hypot(*(b[0] - c)))
        (ax, ay), (bx, by), (cx, cy) = b
        d = 2 * (ax * (by - cy) + bx * (cy - ay) + cx * (ay - by))
        if abs(d) < 1e-12:
            pairs = [through([u, v]) for u, v in ((b[0], b[1]), (b[0], b[2]), (b[1], b[2]))]
            return max(pairs, key=lambda c: c[2])
        ux = ((ax**2 + ay**2) * (by - cy) + (bx**2 + by**2) * (cy - ay) + (cx**2 + cy**2) * (ay - by)) / d
        uy = ((ax**2 + ay**2) * (cx - bx) + (bx**2 + by**2) * (ax - cx) + (cx**2 + cy**2) * (bx - ax)) / d
        return ux, uy, float(np.hypot(ax - ux, ay - uy))

    out = lambda c, q: np.hypot(q[0] - c[0], q[1] - c[1]) > c[2] * (1 + 1e-12) + 1e-12
    c = through(p[:1])
    for i in range(1, len(p)):
        if out(c, p[i]):
            c = through([p[i]])
            for j in range(i):
                if out(c, p[j]):
                    c = through([p[i], p[j]])
                    for k in range(j):
                        if out(c, p[k]):
                            c = through([p[i], p[j], p[k]])
    return float(c[0]), float(c[1]), float(c[2])


def enclosing_circles(points: np.ndarray) -> np.ndarray:
    """Smallest circles ``x, y, r`` round sets of equally many points (sets, points, 2), for few points: the largest of those round two or three of a set."""
    n, many = points.shape[:2]
    out = np.column_stack((points[:, 0], np.zeros(n)))
    for i in range(many):
        for j in range(i):
            for k in range(max(j, 1)):
                a, b, c = points[:, i], points[:, j], points[:, k]
                u, v, w = b - a, c - a, c - b
                ab, ac, bc = ((d * d).sum(axis=1) for d in (u, v, w))
                longest = np.maximum(np.maximum(ab, ac), bc)
                twice = 2 * (u[:, 0] * v[:, 1] - u[:, 1] * v[:, 0])
                # At a right or blunt angle, or on a line, the circle over the longest side holds the third point.
                blunt = (2 * longest >= ab + ac + bc) | (np.abs(twice) < 1e-12)
                over = np.where((ab == longest)[:, None], (a + b) / 2, np.where((ac == longest)[:, None], (a + c) / 2, (b + c) / 2))
                safe = np.where(blunt, 1.0, twice)
                round_ = a + np.column_stack((v[:, 1] * ab - u[:, 1] * ac, u[:, 0] * ac - v[:, 0] * ab)) / safe[:, None]
                x = np.where(blunt[:, None], over, round_)
                r = np.where(blunt, np.sqrt(longest) / 2, np.hypot(x[:, 0] - a[:, 0], x[:, 1] - a[:, 1]))
                larger = r > out[:, 2]
                out[larger] = np.column_stack((x, r))[larger]
    return out


def poly_in_zone(i, j, polygon: np.ndarray) -> bool:
    """Whether ``j`` rules ``i`` out in a whole convex polygon (rows x, y): zones are convex and open, so its corners decide."""
    p = np.asarray(polygon, float).reshape(-1, 2)
    near = np.maximum(np.hypot(p[:, 0] - i[0], p[:, 1] - i[1]) - i[2], 0)
    return bool((near > np.hypot(p[:, 0] - j[0], p[:, 1] - j[1]) + j[2]).all())


def changes_region(i, arcs, j, slack: float = 1e-12) -> bool:
    """Whether the zone of ``j`` takes anything from a region round ``i``, given by its arcs.

    It does if and only if some point of the border goes: regions hold every
    segment to the centre, and zones go on outwards. On an arc the difference of
    1 / distance is a sinusoid, largest at an end of the arc or at its peak.
    """
    t, _ = polar(i, np.asarray(j, float).reshape(1, 3))
    if not len(t):
        return False
    lo, hi = np.array([a[0] for a in arcs]), np.array([a[1] for a in arcs])
    u, v, w = (t[0, c] - np.array([arc[3 + c] for arc in arcs], float) for c in range(3))
    value = lambda phi: u * np.cos(phi) + v * np.sin(phi) - w
    peak = np.mod(np.arctan2(v, u), TURN)
    best = np.maximum(value(lo), value(hi))
    return bool((np.where((lo <= peak) & (peak <= hi), np.hypot(u, v) - w, best) > slack).any())


def _seen_sides(x: float, y: float, x0: float, y0: float, side: float):
    """Sides of a square that a point outside it sees: angles from and to (below a turn), and 1 / distance as ``(A, B)``."""
    x1, y1, turn = x0 + side, y0 + side, 2 * np.pi
    out = []
    for at, lo, hi, upright in ((x0, y0, y1, x < x0), (x1, y0, y1, x > x1)):
        if upright:
            a, b = sorted(np.arctan2(v - y, at - x) if at > x else np.mod(np.arctan2(v - y, at - x), turn) for v in (lo, hi))
            out.append((a, b, 1 / (at - x), 0.0))
    for at, lo, hi, level in ((y0, x0, x1, y < y0), (y1, x0, x1, y > y1)):
        if level:
            a, b = sorted(np.mod(np.arctan2(at - y, v - x), turn) for v in (lo, hi))
            out.append((a, b, 0.0, 1 / (at - y)))
    parts = []
    for a, b, p, q in out:  # a range round direction 0 is two
        parts += [(a + turn, turn, p, q), (0.0, b, p, q)] if a < 0 <= b else [(np.mod(a, turn), np.mod(b, turn) if b < 0 else b, p, q)]
    return parts


def cell_meets_square(centre, arcs, x0: float, y0: float, side: float, slack: float = 1e-12) -> bool:
    """Whether a cell, given by its arcs, has a point in a closed square.

    A cell holds every segment to its centre, so it meets the square if in some
    direction the square begins before the cell ends. Both are given by
    1 / distance, whose difference on an arc is a sinusoid: its largest value
    lies at an end of the common range of angles or at its peak.
    """
    x, y = centre
    if x0 <= x <= x0 + side and y0 <= y <= y0 + side:
        return True
    lo, hi = np.array([a[0] for a in arcs]), np.array([a[1] for a in arcs])
    a, b, k = (np.array([arc[i] for arc in arcs], float) for i in (3, 4, 5))
    for start, end, p, q in _seen_sides(x, y, x0, y0, side):
        s, e = np.maximum(lo, start), np.minimum(hi, end)
        common = s <= e
        u, v = p - a, q - b
        value = lambda phi: u * np.cos(phi) + v * np.sin(phi) + k
        peak = np.mod(np.arctan2(v, u), 2 * np.pi)
        best = np.maximum(value(s), value(e))
        best = np.where((s <= peak) & (peak <= e), np.hypot(u, v) + k, best)
        if (best[common] >= -slack).any():
            return True
    return False


#: Pairs of a square and a candidate that are compared at once, and candidates that are tried before the others.
AT_ONCE, FEW = 200_000, 24


def _ruled(x: np.ndarray, y: np.ndarray, r: np.ndarray, x0: np.ndarray, y0: np.ndarray, side: float, begin: np.ndarray, n: np.ndarray, cands: np.ndarray) -> np.ndarray:
    """Whether one of ``n`` candidates from ``begin`` on rules an object out in the whole of its square: in the middle, then at the corners."""
    own = lambda qx, qy: np.maximum(np.sqrt((qx - x) * (qx - x) + (qy - y) * (qy - y)) - r, 0.0)
    mx, my = x0 + side / 2, y0 + side / 2
    c = np.arange(n.sum()) + np.repeat(begin - np.cumsum(n) + n, n)
    other = cands[c]
    dx, dy, room = np.repeat(mx, n) - other[:, 0], np.repeat(my, n) - other[:, 1], np.repeat(own(mx, my), n) - other[:, 2]
    left = np.flatnonzero((dx * dx + dy * dy < room * room * (1 + 1e-9)) & (room > 0))
    row, (cx, cy, cr) = np.repeat(np.arange(len(n)), n)[left], other[left].T
    for qx, qy in ((x0, y0), (x0 + side, y0 + side), (x0 + side, y0), (x0, y0 + side)):
        dx, dy = qx[row] - cx, qy[row] - cy
        ok = own(qx, qy)[row] > np.sqrt(dx * dx + dy * dy) + cr
        row, cx, cy, cr = row[ok], cx[ok], cy[ok], cr[ok]
    out = np.zeros(len(n), bool)
    out[row] = True
    return out


def nodes_met(objects: np.ndarray, begin: np.ndarray, cands: np.ndarray, who: np.ndarray, nodes: np.ndarray, level: int, levels: int, domain: Domain = DOMAIN) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Quad-tree nodes of the next ``levels`` levels below ``nodes`` (of ``level``) in whose square no one candidate rules out the object ``who``.

    Objects and candidates are rows x, y, r; those of object ``i`` are ``begin[i]`` to ``begin[i + 1]``. Gives object,
    node and level. A candidate at a distance ``l`` rules out nothing nearer than ``(l + s) / 2``, ``s`` the sum of radii,
    and what rules out a square rules out its middle, so corners are compared only where both leave it open.
    """
    z = nodes - (1 << 2 * level)
    ix, iy = (sum((((z >> 2 * b + axis) & 1) << b for b in range(level)), 0 * z) for axis in (0, 1))
    size = np.diff(begin)
    of = np.repeat(np.arange(len(objects)), size)
    gap, s = np.hypot(cands[:, 0] - objects[of, 0], cands[:, 1] - objects[of, 1]), cands[:, 2] + objects[of, 2]
    inner = np.full(len(objects), np.inf)
    np.minimum.at(inner, of, np.where(gap > s, (gap + s) / 2, np.inf))
    inner *= 1 - 1e-9
    out = [(np.zeros(0, int), np.zeros(0, np.int64), np.zeros(0, np.int32))]
    for below in range(level + 1, level + levels + 1):
        k, side = np.arange(4), domain.side / 2.0**below
        nodes, who = (nodes[:, None] * 4 + k).ravel(), np.repeat(who, 4)
        ix, iy = (2 * ix[:, None] + (k & 1)).ravel(), (2 * iy[:, None] + (k >> 1)).ravel()
        x0, y0 = domain.x0 + ix * side, domain.y0 + iy * side
        x, y, r = objects[who].T
        far = np.hypot(np.maximum(np.maximum(x0 - x, x - x0 - side), 0), np.maximum(np.maximum(y0 - y, y - y0 - side), 0)) > inner[who]
        stay, open_ = ~far, np.flatnonzero(far)
        # Most squares are ruled out by many candidates, so a few of each list are tried before the others.
        for first, last in ((np.zeros_like(size), np.minimum(size, FEW)), (np.minimum(size, FEW), size)):
            at, n = open_, (last - first)[who[open_]]
            stay[open_] = True
            for cut in np.split(np.arange(len(at)), np.flatnonzero(np.diff(np.cumsum(n) // AT_ONCE)) + 1):
                o = at[cut]
                stay[o] = ~_ruled(x[o], y[o], r[o], x0[o], y0[o], side, begin[who[o]] + first[who[o]], n[cut], cands)
            open_ = open_[stay[open_]]
        nodes, who, ix, iy = nodes[stay], who[stay], ix[stay], iy[stay]
        out.append((who, nodes, np.full(len(who), below, np.int32)))
    return tuple(map(np.concatenate, zip(*out)))
