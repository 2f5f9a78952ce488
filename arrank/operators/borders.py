"""Borders: fixed queries whose K best tuples prune what lies between them; where to put them."""

from __future__ import annotations

import bisect
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from arrank.functions.dual import frame
from arrank.functions.spec import RankSpec
from arrank.operators import kernel as G


def fraction_bits(spec: RankSpec) -> int:
    """Bits that a border's numerator and denominator may have, so that a * num + b * den stays below 2**62."""
    return 60 - max(a.range for a in spec.attributes).bit_length()


def equi_angle(spec: RankSpec, inner: int) -> list[G.X]:
    """Both ends of the frame and ``inner`` borders at equal angles on the normalised scale."""
    lo, hi = frame(spec)
    bits, out = fraction_bits(spec), [lo]
    one, two = spec.attributes
    for i in range(1, inner + 1):
        x = math.tan(math.pi / 2 * i / (inner + 1)) * one.range / two.range
        at = G.simplest(x, out[-1], hi, bits)
        if at:
            out.append(at)
    return [*out, hi]


#: Abscissas of zero weights: by the first attribute alone, by the second alone. Ties go to the lower id there as anywhere.
LIMITS: list[G.X] = [(0, 1), (1, 0)]


def middle(lo: G.X, hi: G.X, bits: int) -> G.X | None:
    """A border at the middle angle between two, geometrically where they are far apart; none if there is no room."""
    u, v = G.as_float(lo), G.as_float(hi)
    return G.simplest(math.sqrt(u * v) if u > 0 and v > 4 * u else (u + v) / 2, lo, hi, bits)


def kth(lines: DataFrame, xs: list[G.X], k: int, planes: list[int] | None = None) -> DataFrame:
    """border_id, rank, tuple_id, a, b: the k lowest lines at each border. One pass for all borders; each task sends k rows a border at most.

    lines may hold several planes, two columns each after tuple_id; planes says which one a border lies in. The plan is
    the same for any borders, so that its code is compiled once.
    """
    own = lines.select("tuple_id", "a", "b") if planes is None else lines
    at = planes or [0] * len(xs)

    def local(batches):
        best = [tuple(np.empty(0, np.int64) for _ in range(3)) for _ in xs]
        for batch in batches:
            ids, *held = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            for i, (x, p) in enumerate(zip(xs, at)):
                old, a, b = best[i], held[2 * p], held[2 * p + 1]
                if len(old[0]) >= k:
                    worst = G.heights(old[1][-1:], old[2][-1:], x)[0]
                    near = G.heights(a, b, x) <= worst
                    now = tuple(np.concatenate([p, q[near]]) for p, q in zip(old, (ids, a, b)))
                else:
                    now = tuple(np.concatenate([p, q]) for p, q in zip(old, (ids, a, b)))
                rows = G.lowest(now[1], now[2], now[0], x, k)
                best[i] = tuple(c[rows] for c in now)
        border = np.repeat(np.arange(len(xs)), [len(b[0]) for b in best])
        high = [G.heights(a, b, x) for x, (_, a, b) in zip(xs, best)]
        yield pa.RecordBatch.from_arrays([pa.array(border), *(pa.array(np.concatenate(c)) for c in (*zip(*best), high))], names=["border_id", "tuple_id", "a", "b", "height"])

    near = own.mapInArrow(local, "border_id bigint, tuple_id bigint, a bigint, b bigint, height bigint")
    order = Window.partitionBy("border_id").orderBy("height", "tuple_id")
    return near.withColumn("rank", F.row_number().over(order).cast("bigint")).where(F.col("rank") <= k).select("border_id", "rank", "tuple_id", "a", "b")


def kth_by_window(lines: DataFrame, borders: DataFrame, k: int) -> DataFrame:
    """The same in plain SQL terms, for comparison: all lines with all borders (border_id, num, den), ranked. It sorts every pair."""
    both = lines.crossJoin(F.broadcast(borders))
    order = Window.partitionBy("border_id").orderBy(F.col("a") * F.col("num") + F.col("b") * F.col("den"), "tuple_id")
    return both.withColumn("rank", F.row_number().over(order).cast("bigint")).where(F.col("rank") <= k).select("border_id", "rank", "tuple_id", "a", "b")


def heights_at(found: list, xs: list[G.X], k: int) -> list[float | None]:
    """K-th height of each border from the collected rows of kth; none where fewer tuples exist."""
    out: list[float | None] = [None] * len(xs)
    for r in found:
        if r["rank"] == k:
            num, den = xs[r["border_id"]]
            out[r["border_id"]] = (r["a"] * num + r["b"] * den) / den
    return out


# --- histograms of crossings and placements from them ---------------------------------------


def equi_width(lo: float, hi: float, buckets: int) -> list[float]:
    """Edges of ``buckets`` strips of one width."""
    return [lo + (hi - lo) * i / buckets for i in range(buckets + 1)]


def histogram(crossings: DataFrame, lo: float, hi: float, buckets: int) -> DataFrame:
    """bucket, x_lo, x_hi, n_vertices of crossings (x_cross) in [lo, hi), empty buckets included."""
    width = (hi - lo) / buckets
    counted = crossings.where((F.col("x_cross") >= lo) & (F.col("x_cross") < hi)).groupBy(F.floor((F.col("x_cross") - lo) / width).cast("bigint").alias("bucket")).agg(F.count("*").alias("n"))
    every = crossings.sparkSession.range(buckets).withColumnRenamed("id", "bucket")
    joined = every.join(F.broadcast(counted), "bucket", "left")
    return joined.select("bucket", (F.lit(lo) + F.col("bucket") * width).alias("x_lo"), (F.lit(lo) + (F.col("bucket") + 1) * width).alias("x_hi"), F.coalesce("n", F.lit(0)).cast("bigint").alias("n_vertices"))


def update_histogram(before: DataFrame, added: DataFrame, removed: DataFrame, lo: float, hi: float, buckets: int) -> DataFrame:
    """The histogram after crossings came and went; it may touch all buckets."""
    change = histogram(added, lo, hi, buckets).select("bucket", "n_vertices").unionByName(histogram(removed, lo, hi, buckets).select("bucket", (-F.col("n_vertices")).alias("n_vertices")))
    total = change.groupBy("bucket").agg(F.sum("n_vertices").alias("d"))
    return before.join(F.broadcast(total), "bucket", "left").select("bucket", "x_lo", "x_hi", (F.col("n_vertices") + F.coalesce("d", F.lit(0))).cast("bigint").alias("n_vertices"))


def equi_depth_groups(hist: DataFrame, depth: int) -> DataFrame:
    """Buckets merged until each holds about ``depth`` crossings: strip, first and last bucket, n_vertices."""
    running = F.sum("n_vertices").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))
    grouped = hist.withColumn("strip", F.floor(F.coalesce(running, F.lit(0)) / depth).cast("bigint"))
    return grouped.groupBy("strip").agg(F.min("bucket").alias("first_bucket"), F.max("bucket").alias("last_bucket"), F.sum("n_vertices").cast("bigint").alias("n_vertices"))


def min_max(counts: list[int], strips: int) -> list[int]:
    """Last bucket of each strip so that the fullest of at most ``strips`` is least; binary search over the limit."""

    def cut(limit: int) -> list[int] | None:
        out, total = [], 0
        for i, c in enumerate(counts):
            if c > limit:
                return None
            if total + c > limit:
                out.append(i - 1)
                total = 0
            total += c
        out.append(len(counts) - 1)
        return out if len(out) <= strips else None

    lo, hi = 0, sum(counts)
    limit = bisect.bisect_left(range(lo, hi + 1), True, key=lambda v: cut(v) is not None)
    return cut(limit)


def v_optimal(counts: list[int], strips: int) -> list[int]:
    """Last bucket of each of ``strips`` strips with the least sum of squares within them."""
    n = len(counts)
    s, q = np.r_[0, np.cumsum(counts)].astype(float), np.r_[0, np.cumsum(np.square(counts))].astype(float)
    cost = lambda i, j: q[j] - q[i] - (s[j] - s[i]) ** 2 / (j - i)
    best = np.full((strips + 1, n + 1), np.inf)
    back = np.zeros((strips + 1, n + 1), int)
    best[0, 0] = 0
    for b in range(1, strips + 1):
        for j in range(1, n + 1):
            options = [best[b - 1, i] + cost(i, j) for i in range(j)]
            back[b, j] = int(np.argmin(options))
            best[b, j] = options[back[b, j]]
    out, j = [], n
    for b in range(strips, 0, -1):
        out.append(j - 1)
        j = back[b, j]
        if j == 0:
            break
    return out[::-1]


def placement_borders(survivors: DataFrame, strips: list, spec: RankSpec, method: str, v_max: int, buckets: int) -> list[G.X]:
    """Borders from a histogram of the survivors' crossings over ``buckets`` strips of equal angle (on the normalised scale).

    equi_width keeps as many buckets, of equal angle, as strips of v_max crossings would take; equi_depth merges
    buckets up to v_max; min_max and v_opt cut for that many strips. Each strip's crossings are counted in its own
    group; only counts leave it.
    """
    lo, hi = frame(spec)
    one, two = spec.attributes
    scale, ends = one.range / two.range, {s.strip_id: (s.lo, s.hi) for s in strips}

    def count(key, pdf):
        import pandas as pd

        a, b = (pdf[c].to_numpy(np.int64) for c in ("a", "b"))
        i, j = G.crossings(a, b, *ends[key[0]])
        x = G.crossing_x(a.astype(float), b.astype(float), i, j)
        at, n = np.unique(np.minimum((np.arctan(x / scale) / (math.pi / 2) * buckets).astype(np.int64), buckets - 1), return_counts=True)
        return pd.DataFrame({"bucket": at, "n": n})

    counts = [0] * buckets
    for r in survivors.groupBy("strip_id").applyInPandas(count, "bucket bigint, n bigint").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        counts[r["bucket"]] = r["n"]
    strips_wanted = min(buckets, max(1, -(-sum(counts) // v_max)))
    if method == "equi_width":
        last = [(i + 1) * buckets // strips_wanted - 1 for i in range(strips_wanted)]
    elif method == "equi_depth":
        last, total = [], 0
        for i, c in enumerate(counts):
            if total and total + c > v_max:
                last.append(i - 1)
                total = 0
            total += c
        last.append(buckets - 1)
    elif method == "min_max":
        last = min_max(counts, strips_wanted)
    elif method == "v_opt":
        last = v_optimal(counts, strips_wanted)
    else:
        raise ValueError(f"placement {method!r}")
    out, bits = [lo], fraction_bits(spec)
    for i in last[:-1]:
        at = G.simplest(math.tan((i + 1) / buckets * math.pi / 2) * scale, out[-1], hi, bits)
        if at:
            out.append(at)
    return [*out, hi]


#: Best vertices per strip reported for buffers up to so many tuples: for one plane, for strips.
RECOMMENDED = [(100_000, 100, 500), (500_000, 200, 1000), (1_000_000, 500, 1000), (2_000_000, 500, 5000)]


def recommended_vmax(n: int, kind: str = "strip") -> int:
    for most, plane, strip in RECOMMENDED:
        if n <= most:
            return plane if kind == "plane" else strip
    return 1000 if kind == "plane" else 5000
