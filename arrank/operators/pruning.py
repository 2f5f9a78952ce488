"""Tuple pruning: which lines can be among the K best anywhere between two borders."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from arrank.operators import kernel as G
from arrank.operators.borders import LIMITS, heights_at, kth, middle


@dataclass(frozen=True)
class Seed:
    """A strip between two borders with its pruning point; without one nothing is pruned."""

    strip_id: int
    lo: G.X
    hi: G.X
    x: float | None
    y: float | None


def between_borders(xs: list[G.X], y: list[float | None], cap_slope: bool = False, top_slope: float = float("inf")) -> list[Seed]:
    """Strips between neighbouring borders, given the K-th heights at them."""
    out = []
    for i in range(len(xs) - 1):
        point = (None, None) if y[i] is None or y[i + 1] is None else G.pruning_point(xs[i], y[i], xs[i + 1], y[i + 1], cap_slope, top_slope)
        out.append(Seed(i, xs[i], xs[i + 1], *point))
    return out


def seeds(lines: DataFrame, xs: list[G.X], k: int, cap_slope: bool = False, top_slope: float = float("inf")) -> list[Seed]:
    """Strips between neighbouring borders. Collects a row a border."""
    return between_borders(xs, heights_at(kth(lines, xs, k).where(F.col("rank") == k).collect(), xs, k), cap_slope, top_slope)


def placed(lines: DataFrame, xs: list[G.X], k: int, most: int, bits: int, cap_slope: bool = False, top_slope: float = float("inf"), rounds: int = 24) -> tuple[list[Seed], dict[int, int], list]:
    """Strips in which at most ``most`` lines survive (of equal ones k), how many do, and the k best by either attribute alone.

    A strip with more is split at its middle angle, as often as it takes; each round is two narrow passes over the
    tuples, for the new borders and for the new strips. A strip too narrow to be split stays, and after
    ``rounds`` any does.
    """
    return placed_all(lines.select("tuple_id", "a", "b"), [xs], k, most, [bits], cap_slope, [top_slope], rounds)[0]


def placed_all(lines: DataFrame, frames: list[list[G.X]], k: int, most: int, bits: list[int], cap_slope: bool = False, top_slopes: list[float] | None = None, rounds: int = 24) -> list[tuple[list[Seed], dict[int, int], list]]:
    """The same for several planes, in the passes that one takes: lines has two columns for each after tuple_id, frames its first borders."""
    planes, slopes = range(len(frames)), top_slopes or [float("inf")] * len(frames)
    frames, y, counts, best = list(frames), [{} for _ in planes], [{} for _ in planes], None
    for turn in range(rounds + 1):
        new = [(p, x) for p in planes for x in frames[p] if x not in y[p]]
        asked = new if best else [*new, *((p, x) for p in planes for x in LIMITS)]
        # Of a border only its k-th line is needed here, of the limits all k.
        found = kth(lines, [x for _, x in asked], k, [p for p, _ in asked]).where((F.col("rank") == k) | (F.col("border_id") >= len(new))).collect()
        for (p, x), high in zip(new, heights_at([r for r in found if r.border_id < len(new)], [x for _, x in new], k)):
            y[p][x] = high
        if best is None:
            best = [[] for _ in planes]
            for r in found:
                if r.border_id >= len(new):
                    p, side = divmod(int(r.border_id) - len(new), len(LIMITS))
                    best[p].append((side, r["rank"], r.tuple_id, r.a, r.b))
        strips = [between_borders(frames[p], [y[p][x] for x in frames[p]], cap_slope, slopes[p]) for p in planes]
        fresh = [(p, s) for p in planes for s in strips[p] if (s.lo, s.hi) not in counts[p]]
        n = {r[0]: r[1] for r in survivors(lines, [replace(s, strip_id=i) for i, (_, s) in enumerate(fresh)], k, [p for p, _ in fresh]).groupBy("strip_id").count().collect()}
        for i, (p, s) in enumerate(fresh):
            counts[p][s.lo, s.hi] = n.get(i, 0)
        more = [[x for s in strips[p] if counts[p][s.lo, s.hi] > most and (x := middle(s.lo, s.hi, bits[p]))] for p in planes]
        if not any(more) or turn == rounds:
            return [(strips[p], {s.strip_id: counts[p][s.lo, s.hi] for s in strips[p]}, best[p]) for p in planes]
        frames = [sorted({*frames[p], *more[p]}, key=lambda x: x[0] / x[1]) for p in planes]


def survivors(lines: DataFrame, strips: list[Seed], cap: int, planes: list[int] | None = None) -> DataFrame:
    """strip_id, tuple_id, a, b of each strip's survivors, of equal lines ``cap`` of lowest id: each task keeps no more than that, and one small exchange the rest. planes says which plane a strip lies in, where lines holds several."""
    points = [(s.strip_id, s.x, s.y, p) for s, p in zip(strips, planes or [0] * len(strips))]

    def local(batches):
        held, total = [], 0

        def compact():
            nonlocal held, total
            s, a, b, ids = (np.concatenate(c) for c in zip(*held))
            order = np.lexsort((ids, b, a, s))
            s, a, b, ids = s[order], a[order], b[order], ids[order]
            new = np.flatnonzero(np.r_[True, (s[1:] != s[:-1]) | (a[1:] != a[:-1]) | (b[1:] != b[:-1])]) if len(s) else np.empty(0, np.int64)
            keep = np.arange(len(s)) - np.repeat(new, np.diff(np.r_[new, len(s)])) < cap
            held, total = [(s[keep], a[keep], b[keep], ids[keep])], int(keep.sum())

        limit = 1 << 18
        for batch in batches:
            ids, *own = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            for sid, x, y, p in points:
                a, b = own[2 * p], own[2 * p + 1]
                rows = np.flatnonzero(G.passes(a, b, x, y)) if x is not None else np.arange(len(a))
                held.append((np.full(len(rows), sid, np.int64), a[rows], b[rows], ids[rows]))
                total += len(rows)
            if total > limit:
                compact()
                limit = max(limit, 2 * total)
        if held:
            compact()
            s, a, b, ids = held[0]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in (s, ids, a, b)], names=["strip_id", "tuple_id", "a", "b"])

    read = lines.select("tuple_id", "a", "b") if planes is None else lines
    own = read.mapInArrow(local, "strip_id bigint, tuple_id bigint, a bigint, b bigint")
    order = Window.partitionBy("strip_id", "a", "b").orderBy("tuple_id")
    return own.withColumn("n", F.row_number().over(order)).where(F.col("n") <= cap).drop("n")


def seed_frame(lines: DataFrame, strips: list[Seed]) -> DataFrame:
    rows = [(s.strip_id, *s.lo, *s.hi, s.x, s.y) for s in strips]
    return lines.sparkSession.createDataFrame(rows, "strip_id bigint, lo_num bigint, lo_den bigint, hi_num bigint, hi_den bigint, x_i double, y_i double")


def by_strip(lines: DataFrame, strips: list[Seed]) -> DataFrame:
    """strip_id, tuple_id, a, b of each strip's survivors: a narrow pass with the strips broadcast. A line above every point drops out on one comparison a strip."""
    s = F.broadcast(seed_frame(lines, strips).select("strip_id", "x_i", "y_i"))
    low = F.col("x_i").isNull() | (F.col("a") * F.col("x_i") + F.col("b") <= F.col("y_i") * (1 + G.SLACK) + G.SLACK)
    return lines.join(s, low).select("strip_id", "tuple_id", "a", "b")


def union(survivors: DataFrame) -> DataFrame:
    return survivors.select("tuple_id", "a", "b").dropDuplicates(["tuple_id"])


def between(lines: DataFrame, one: G.X, two: G.X, k: int, **options) -> DataFrame:
    """Survivors for all queries from one border to the other."""
    return by_strip(lines, seeds(lines, [one, two], k, **options)).drop("strip_id")


def halfspace(points: DataFrame, hi1: int, hi2: int, x: float, y: float) -> DataFrame:
    """The same test in the primal plane: tuples on or above the line that the point (x, y) is the dual of. Nothing is divided, so x may be 0."""
    return points.where((F.lit(hi2) - F.col("x2")) * F.lit(float(x)) + (F.lit(hi1) - F.col("x1")) <= F.lit(float(y)))
