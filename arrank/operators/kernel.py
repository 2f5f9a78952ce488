"""Exact line geometry of one strip, in numpy and Python integers.

Lines are integer pairs (a, b), abscissas fractions (num, den). The height of a line at one is compared
as a * num + b * den. Equal lines are one line with several ids.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction

import numpy as np

X = tuple[int, int]

#: Doubles of run ends are widened by this much, so that no rounding hides an answer; ranks are settled with integers.
SLACK = 1e-9


def as_float(x: X) -> float:
    return x[0] / x[1]


def heights(a: np.ndarray, b: np.ndarray, x: X) -> np.ndarray:
    return a * np.int64(x[0]) + b * np.int64(x[1])


def lowest(a: np.ndarray, b: np.ndarray, ids: np.ndarray, x: X, k: int) -> np.ndarray:
    """Rows of the k lowest lines at x, lowest first, ties by id. Only those not above the k-th are sorted."""
    y = heights(a, b, x)
    if len(y) > k > 0:
        near = np.flatnonzero(y <= np.partition(y, k - 1)[k - 1])
    else:
        near = np.arange(len(y))
    return near[np.lexsort((ids[near], y[near]))][:k]


def greater_before(values: np.ndarray) -> np.ndarray:
    """Of each value how many greater ones come before it, in n log n: split by one bit of their ranks after the other, ones and zeros that part there are compared."""
    n = len(values)
    out, order = np.zeros(n, np.int64), np.arange(n)
    rank = np.unique(values, return_inverse=True)[1]
    for bit in range(int(rank.max(initial=0)).bit_length() - 1, -1, -1):
        group, one = rank[order] >> (bit + 1), (rank[order] >> bit) & 1
        ones = np.cumsum(one) - one
        first = np.maximum.accumulate(np.where(np.r_[True, group[1:] != group[:-1]], np.arange(n), 0))
        zero = one == 0
        out[order[zero]] += (ones - ones[first])[zero]
        order = order[np.argsort(rank[order] >> bit, kind="stable")]
    return out


def pruning_point(x1: X, y1: float, x2: X, y2: float, cap_slope: bool = False, top_slope: float = np.inf) -> tuple[float, float]:
    """The point that a line must pass on or below to be among the best anywhere in [x1, x2], given the K-th heights at its ends.

    Up to the right border, the K lines at the left end stay below the line through the origin and their highest
    point, those at the right end below a level line; where these two meet is the point. No height at the left end:
    the lines there are level, and the right end's height holds throughout. cap_slope uses that no slope exceeds
    ``top_slope`` either.
    """
    u1, u2 = as_float(x1), as_float(x2)
    if y1 <= 0:
        return (u1, y2) if cap_slope and top_slope < np.inf and y2 <= 0 else (u2 if u1 > 0 else 0.0, y2)
    if u1 <= 0:
        return 0.0, y2
    if cap_slope and y1 / u1 > top_slope:
        return max(u1, min(u2, u1 + (y2 - y1) / top_slope)), y2
    return max(u1, min(u2, y2 * u1 / y1)), y2


def passes(a: np.ndarray, b: np.ndarray, x: float, y: float) -> np.ndarray:
    """Lines not above the point; a hair's breadth above counts as not above."""
    return a * x + b <= y * (1 + SLACK) + SLACK


def crossings(a: np.ndarray, b: np.ndarray, lo: X, hi: X) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (i, j) of lines that cross at an abscissa in (lo, hi), ends not included."""
    i, j = np.triu_indices(len(a), 1)
    # They cross inside where their order strictly changes between the ends.
    left, right = heights(a, b, lo), heights(a, b, hi)
    p, q = left[i] - left[j], right[i] - right[j]
    ok = ((p > 0) & (q < 0)) | ((p < 0) & (q > 0))
    return i[ok], j[ok]


def crossing_x(a: np.ndarray, b: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    return (b[j] - b[i]) / (a[i] - a[j])


def simplest(x: float, lo: X, hi: X, bits: int) -> X | None:
    """A fraction near x, of numbers below 2**bits, strictly between lo and hi; none if there is no room."""
    f = Fraction(x)
    for limit in (1 << 12, 1 << 20, 1 << bits):
        g = f.limit_denominator(limit)
        if g.numerator >= 1 << bits and f > 1:
            g = Fraction(int(f))
        if Fraction(*lo) < g < Fraction(*hi) and g.numerator < 1 << bits and g.denominator < 1 << bits:
            return g.numerator, g.denominator
    return None


@dataclass
class Runs:
    """Rank runs: rows of line, rank (1 + tuples strictly below), from, to."""

    line: list = field(default_factory=list)
    rank: list = field(default_factory=list)
    start: list = field(default_factory=list)
    end: list = field(default_factory=list)

    def add(self, line, rank, start, end):
        self.line.append(line), self.rank.append(rank), self.start.append(start), self.end.append(end)


def rank_runs(a: np.ndarray, b: np.ndarray, weight: np.ndarray, lo: X, hi: X, cap: int) -> tuple[Runs, int]:
    """Runs of rank up to ``cap`` of distinct lines over [lo, hi], and the number of crossing pairs inside.

    All lines through one point turn round there together. At such a point, and where lines tie at an end of
    the strip, each of them may come first by id: a run of length 0 gives it the best rank it can have there.
    """
    n = len(a)
    runs = Runs()
    y, yr = heights(a, b, lo), heights(a, b, hi)
    order = np.lexsort((a, y))  # just right of lo
    pos = np.empty(n, np.int64)
    pos[order] = np.arange(n)
    i, j = np.triu_indices(n, 1)
    p, q = y[i] - y[j], yr[i] - yr[j]
    change = ((p > 0) & (q <= 0)) | ((p < 0) & (q >= 0))
    i, j = i[change], j[change]
    inside = int(np.count_nonzero((yr[i] - yr[j]) != 0))
    num, den = b[j] - b[i], a[i] - a[j]
    events = sorted(zip((((int(s) << 84) // int(t)) for s, t in zip(num, den)), i.tolist(), j.tolist()))
    xlo, xhi = as_float(lo), as_float(hi)
    w = weight.tolist()
    line_at = order.tolist()
    where = pos.tolist()
    before = [0]  # tuples below each place
    for k in line_at:
        before.append(before[-1] + w[k])
    since = {}
    for place, k in enumerate(line_at):
        since[k] = xlo
        if before[place] >= cap:
            break
    # Ties at the left end.
    place = 0
    while place < n and before[place] < cap:
        end = place
        while end + 1 < n and y[line_at[end + 1]] == y[line_at[place]]:
            end += 1
        if end > place:
            for t in range(place, end + 1):
                runs.add(line_at[t], before[place] + 1, xlo, xlo)
        place = end + 1

    def close(k, place, x):
        if before[place] < cap:
            runs.add(k, before[place] + 1, since.get(k, xlo), x)

    e, total = 0, len(events)
    while e < total:
        f, key = e, events[e][0]
        touched = set()
        while f < total and events[f][0] == key:
            touched.add(events[f][1]), touched.add(events[f][2])
            f += 1
        s, t = int(num_of(events[e], b)), int(den_of(events[e], a))
        x = s / t
        last = s * hi[1] == t * hi[0]
        # Lines that meet at this abscissa form blocks of neighbours, each through one point.
        places = sorted(where[k] for k in touched)
        u = 0
        while u < len(places):
            v = u
            h0 = _height(a, b, line_at[places[u]], s, t)
            while v + 1 < len(places) and _height(a, b, line_at[places[v + 1]], s, t) == h0:
                v += 1
            first, stop = places[u], places[v]
            block = line_at[first : stop + 1]
            if before[first] < cap:
                if len(block) > 2 or last:
                    for k in block:
                        runs.add(k, before[first] + 1, x, x)
                if not last:
                    for d, k in enumerate(block):
                        close(k, first + d, x)
            if not last:
                block.reverse()
                line_at[first : stop + 1] = block
                for d, k in enumerate(block):
                    where[k] = first + d
                    before[first + d + 1] = before[first + d] + w[k]
                    since[k] = x
            u = v + 1
        e = f
    for place, k in enumerate(line_at):
        if before[place] >= cap:
            break
        close(k, place, xhi)
    return runs, inside


def num_of(event, b):
    return b[event[2]] - b[event[1]]


def den_of(event, a):
    return a[event[1]] - a[event[2]]


def _height(a, b, k, s, t):
    return int(a[k]) * s + int(b[k]) * t if t > 0 else -(int(a[k]) * s + int(b[k]) * t)


@dataclass
class Strip:
    lo: X
    hi: X
    point: tuple[float, float]
    rows: np.ndarray  # of its survivors
    vertices: int
    pruned_from: int


def survivors_between(a, b, ids, rows, lo: X, hi: X, cap: int, cap_slope: bool, top_slope: float) -> tuple[tuple[float, float], np.ndarray]:
    """Pruning point of [lo, hi] and those of ``rows`` that pass it. With fewer rows than ``cap`` all do."""
    if len(rows) < cap:
        return (np.inf, np.inf), rows
    y = []
    for x in (lo, hi):
        k = lowest(a[rows], b[rows], ids[rows], x, cap)[-1]
        y.append(float(heights(a[rows[k : k + 1]], b[rows[k : k + 1]], x)[0]) / x[1])
    point = pruning_point(lo, y[0], hi, y[1], cap_slope, top_slope)
    return point, rows[passes(a[rows], b[rows], *point)]


def count_vertices(a, b, ids, rows, lo: X, hi: X) -> tuple[int, float]:
    """Crossings inside the strip and their median."""
    i, j = crossings(a[rows], b[rows], lo, hi)
    x = crossing_x(a[rows].astype(float), b[rows].astype(float), i, j)
    return len(i), float(np.median(x)) if len(x) else 0.0


def split_until(a, b, ids, lo: X, hi: X, cap: int, most: int, bits: int, cap_slope: bool = False, top_slope: float = np.inf, crowd: int = 3000) -> list[Strip]:
    """Strips of at most ``most`` crossings each: a fuller one is split at its median crossing and both halves are pruned again.

    Where more than ``crowd`` lines survive, crossings are not counted yet; the middle angle splits first.
    A strip whose crossings leave no room for another border stays as it is.
    """
    done, todo = [], [(lo, hi, np.arange(len(a)))]
    while todo:
        lo, hi, rows = todo.pop()
        point, kept = survivors_between(a, b, ids, rows, lo, hi, cap, cap_slope, top_slope)
        crowded = len(kept) > crowd
        n, middle = (-1, 0.0) if crowded else count_vertices(a, b, ids, kept, lo, hi)
        if not crowded and n <= most:
            done.append(Strip(lo, hi, point, kept, n, len(rows)))
            continue
        if crowded:
            u, v = np.arctan(as_float(lo)), np.arctan(as_float(hi))
            middle = float(np.tan((u + v) / 2))
        at = simplest(middle, lo, hi, bits)
        if at is None:
            n = n if n >= 0 else count_vertices(a, b, ids, kept, lo, hi)[0]
            done.append(Strip(lo, hi, point, kept, n, len(rows)))
            continue
        todo += [(at, hi, kept), (lo, at, kept)]
    return done
