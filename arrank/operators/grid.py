"""Grid monitor: the competitor. A regular grid over the buffer, visited from the best corner down.

Its inner algorithm is not in our source; this one follows public practice for top-k monitoring on grids.
"""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from arrank.functions.spec import RankSpec, score
from arrank.operators.topk import query_weights, ranked


def gridded(points: DataFrame, spec: RankSpec, g: int) -> DataFrame:
    """points with their cell's numbers c1, c2 of g by g."""
    cell = lambda n, a: F.least(F.lit(g - 1), F.floor((F.col(n) - a.lo) * g / a.range)).cast("bigint")
    return points.select("*", *(cell(n, a).alias(f"c{i + 1}") for i, (n, a) in enumerate(zip(("x1", "x2"), spec.attributes))))


def cells(grid: DataFrame) -> DataFrame:
    """c1, c2, n and the tight corners of each cell in use: at most g * g rows."""
    return grid.groupBy("c1", "c2").agg(F.count("*").alias("n"), F.max("x1").alias("hi1"), F.max("x2").alias("hi2"), F.min("x1").alias("lo1"), F.min("x2").alias("lo2"))


def needed_cells(grid: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, c1, c2, n of the cells to visit: the k-th best cannot be below the worst corner by which k tuples are reached, so cells whose best corner is lie beyond."""
    w1, w2 = query_weights(queries)
    both = F.broadcast(cells(grid)).crossJoin(F.broadcast(queries))
    both = both.select("query_id", "k", "c1", "c2", "n", (w1 * F.col("hi1") + w2 * F.col("hi2")).alias("best"), (w1 * F.col("lo1") + w2 * F.col("lo2")).alias("worst"))
    so_far = F.sum("n").over(Window.partitionBy("query_id").orderBy(F.desc("worst"), "c1", "c2").rowsBetween(Window.unboundedPreceding, 0))
    floor = F.max(F.when(F.col("reached") >= F.col("k"), F.col("worst"))).over(Window.partitionBy("query_id"))
    return both.withColumn("reached", so_far).withColumn("floor", floor).where(F.col("floor").isNull() | (F.col("best") >= F.col("floor"))).select("query_id", "c1", "c2", "n")


def topk(points: DataFrame, spec: RankSpec, queries: DataFrame, g: int = 32) -> DataFrame:
    """query_id, rank, tuple_id, score: an equi-join of the tuples with the cells each query needs."""
    grid = gridded(points, spec, g)
    wanted = needed_cells(grid, queries).join(F.broadcast(queries), "query_id")
    hit = grid.join(F.broadcast(wanted.drop("n")), ["c1", "c2"])
    return ranked(hit.select("query_id", "k", "tuple_id", score(query_weights(queries), ["x1", "x2"]).alias("score")))


def visits(points: DataFrame, spec: RankSpec, queries: DataFrame, g: int) -> DataFrame:
    """query_id, cells_visited, rows_visited."""
    return needed_cells(gridded(points, spec, g), queries).groupBy("query_id").agg(F.count("*").alias("cells_visited"), F.sum("n").alias("rows_visited"))


def halfspace(points: DataFrame, spec: RankSpec, x: float, y: float, g: int = 32) -> DataFrame:
    """Tuples that pass the pruning test of the point (x, y): only cells whose best corner passes are looked into."""
    grid = gridded(points, spec, g)
    one, two = spec.attributes
    low = lambda p, q: (F.lit(two.hi) - F.col(q)) * F.lit(float(x)) + (F.lit(one.hi) - F.col(p)) <= F.lit(float(y))
    good = cells(grid).where(low("hi1", "hi2")).select("c1", "c2")
    return grid.join(F.broadcast(good), ["c1", "c2"], "left_semi").where(low("x1", "x2")).drop("c1", "c2")


def monitor(points: DataFrame, queries: DataFrame, arrival: str, window: int, step: int, cycles: int | None, policy: str = "skyband") -> DataFrame:
    """Persistent queries over a count window: query_id, cycle, rank, tuple_id, score, recomputed.

    Cycle c sees the tuples of arrival number in (start + c * step, start + c * step + window], start being one less than
    the lowest. Without ``cycles`` they go on to the newest tuple, where the last window ends. 'recompute': each query keeps its k best and computes them anew when one expires. 'skyband': it keeps
    all tuples that fewer than k later and better ones dominate, so that expiry needs no new computation.
    Each query is one group; the state never leaves it.
    """
    first, newest = (x or 0 for x in points.agg(F.min(arrival), F.max(arrival)).first())
    last = None
    if cycles is None:
        cycles, last = 1 + max(0, -((first + window - 1 - newest) // step)), newest + 1
    scored = points.crossJoin(F.broadcast(queries)).select("query_id", "k", F.col(arrival).alias("at"), "tuple_id", score(query_weights(queries), ["x1", "x2"]).alias("score")).where(F.col("at") < first + window + step * cycles)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("at")
        k = int(pdf["k"].iloc[0])
        rows = list(zip(pdf["at"], -pdf["score"], pdf["tuple_id"]))
        out, held, i, j, redone = [], [], 0, 0, 0
        for c in range(cycles):
            hi = first + c * step + window
            hi = hi if last is None else min(hi, last)
            lo, fresh = hi - window, []
            while i < len(rows) and rows[i][0] < hi:
                fresh.append(rows[i])
                i += 1
            alive = [r for r in held if r[0] >= lo]
            fresh = [r for r in fresh if r[0] >= lo]
            if policy == "recompute":
                if len(alive) < len(held) or c == 0:
                    while j < i and rows[j][0] < lo:
                        j += 1
                    alive, fresh = [], rows[j:i]
                    redone += c > 0
                held = heapq.nsmallest(k, alive + fresh, key=lambda r: (r[1], r[2]))
            else:
                # From the newest on, a tuple stays while fewer than k newer ones rank before it.
                held, best = [], []
                for r in sorted(alive + fresh, reverse=True):
                    key = (-r[1], -r[2])
                    if len(best) < k:
                        heapq.heappush(best, key)
                        held.append(r)
                    elif key > best[0]:
                        heapq.heapreplace(best, key)
                        held.append(r)
            for n, r in enumerate(heapq.nsmallest(k, held, key=lambda r: (r[1], r[2]))):
                out.append((pdf["query_id"].iloc[0], c, n + 1, r[2], -r[1], redone))
        return pd.DataFrame(out, columns=["query_id", "cycle", "rank", "tuple_id", "score", "recomputed"]).astype("int64")

    return scored.groupBy("query_id").applyInPandas(run, "query_id bigint, cycle bigint, rank bigint, tuple_id bigint, score bigint, recomputed bigint")
