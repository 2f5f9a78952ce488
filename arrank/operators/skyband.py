"""k-skyband: tuples that fewer than k others dominate; a yardstick for the number of survivors, not a bound of it."""

from __future__ import annotations

import bisect

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.operators import kernel as G
from arrank.sources.store import cut


def of_arrays(x1: np.ndarray, x2: np.ndarray, k: int) -> np.ndarray:
    """Rows of the k-skyband. Best first by x1, then x2; the k largest x2 so far tell whether k earlier ones dominate."""
    order = np.lexsort((-x2, -x1))
    best: list[int] = []
    keep, i, n = [], 0, len(order)
    while i < n:
        r = order[i]
        j = i
        while j < n and x1[order[j]] == x1[r] and x2[order[j]] == x2[r]:
            j += 1
        if len(best) < k or best[-k] < x2[r]:
            keep.extend(order[i:j])
            for _ in range(min(j - i, k)):
                bisect.insort(best, x2[r])
            del best[: max(0, len(best) - k)]
        i = j
    return np.array(keep, np.int64)


def compute(points: DataFrame, k: int) -> DataFrame:
    """tuple_id, x1, x2 of the k-skyband: each task keeps its own, one task merges these few."""

    def local(batches):
        held = None
        for b in batches:
            t = pa.Table.from_batches([b])
            held = t if held is None else pa.concat_tables([held, t])
            x1, x2 = (held[c].to_numpy() for c in ("x1", "x2"))
            held = held.take(pa.array(of_arrays(x1, x2, k)))
        if held is not None:
            yield from held.combine_chunks().to_batches()

    schema = "tuple_id bigint, x1 bigint, x2 bigint"
    own = points.select("tuple_id", "x1", "x2")
    # An exchange, not coalesce(1): that would pull the scan and the first pass into one task.
    return own.mapInArrow(local, schema).repartition(1).mapInArrow(local, schema)


def dominators(x1: np.ndarray, x2: np.ndarray) -> np.ndarray:
    """How many rows dominate each. They all come before it, best first by x1, then x2; of the equal ones before it none does."""
    order = np.lexsort((-x2, -x1))
    a, b, place = x1[order], x2[order], np.arange(len(order))
    rank = np.empty_like(place)
    rank[np.lexsort((-place, b))] = place  # of equal x2 the earlier is the greater
    first = np.maximum.accumulate(np.where(np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])], place, 0)) if len(place) else place
    out = np.empty_like(place)
    out[order] = G.greater_before(rank) - (place - first)
    return out


def dominated_counts(points: DataFrame, k: int) -> DataFrame:
    """The same by its definition, the number of dominators among all tuples. Those that k of their own task's dominate go first; of the rest each distinct point is compared with every tuple."""

    def local(batches):
        held = None
        for b in batches:
            t = pa.Table.from_batches([b])
            held = t if held is None else pa.concat_tables([held, t])
            x1, x2 = (held[c].to_numpy() for c in ("x1", "x2"))
            held = held.take(pa.array(np.flatnonzero(dominators(x1, x2) < k)))
        if held is not None:
            yield from held.combine_chunks().to_batches()

    own = points.select("tuple_id", "x1", "x2")
    p, q = cut(own.mapInArrow(local, "tuple_id bigint, x1 bigint, x2 bigint")), own.select(F.col("x1").alias("y1"), F.col("x2").alias("y2"))
    better = (F.col("y1") >= F.col("x1")) & (F.col("y2") >= F.col("x2")) & ((F.col("y1") > F.col("x1")) | (F.col("y2") > F.col("x2")))
    counted = q.join(F.broadcast(p.select("x1", "x2").distinct()), better).groupBy("x1", "x2").agg(F.count("*").alias("n"))
    return p.join(counted, ["x1", "x2"], "left").where(F.coalesce("n", F.lit(0)) < k).select("tuple_id", "x1", "x2")
