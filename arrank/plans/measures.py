"""Cost and accuracy measures of the methods, as DataFrames or closed forms."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.operators import kernel, maintain, pruning, skyband
from arrank.operators.index import Index, build


def index_profile(index: Index) -> DataFrame:
    """kind, strips, survivors (all strips), strip_survivors (their sum), vertices, mean, cv, most."""
    n = index.survivors.agg(F.count_distinct("tuple_id").alias("survivors"), F.count("*").alias("strip_survivors"))
    return maintain.strip_stats(index).crossJoin(n).select(F.lit(index.kind).alias("kind"), "strips", "survivors", "strip_survivors", "vertices", "mean", "cv", "most")


def complexity(index: Index) -> DataFrame:
    """strip_id, lines, vertices, edges, faces of each strip's arrangement in its frame, by the closed forms."""
    v, n = F.col("n_vertices"), F.col("n_lines")
    return index.strips.select("strip_id", n.alias("lines"), (v + 2 * n + 4).alias("vertices"), (3 * n + 2 * v + 4).alias("edges"), (v + n + 1).alias("faces"))


def pruning_ratio(index: Index) -> DataFrame:
    """tuples, survivors and the share that was pruned."""
    return index.points.agg(F.count("*").alias("tuples")).crossJoin(index.survivors.agg(F.count_distinct("tuple_id").alias("survivors"))).withColumn("pruned", 1 - F.col("survivors") / F.col("tuples"))


def skyband_estimate(n: int, k: int, d: int = 2) -> float:
    """Expected size of the k-skyband of n uncorrelated tuples."""
    return k * math.log(max(n, 2)) ** (d - 1) / math.factorial(d - 1)


def predicted_cost(n: int, k: int, d: int = 2) -> dict[str, float]:
    """Orders of growth of the direct method in d dimensions on uncorrelated data: survivors, space, and query or update."""
    survivors = skyband_estimate(n, k, d)
    return {"survivors": survivors, "space": survivors**d, "query": survivors ** ((d + 1) / 2)}


def index_bytes(index: Index) -> DataFrame:
    """kind, n, bytes: rows of the index tables and their width in memory (8 bytes a number)."""
    width = {"run": 7, "line": 4, "strip": 11, "border": 11, "limit": 5}
    per = F.create_map(*(F.lit(x) for kv in width.items() for x in kv))
    return index.parts.groupBy("kind").agg(F.count("*").alias("n")).withColumn("bytes", F.col("n") * per[F.col("kind")] * 8)


def mismatches(one: DataFrame, other: DataFrame) -> DataFrame:
    """n_mismatches of two result relations (query_id, rank, tuple_id): 0 for an exact method."""
    p, q = (d.select("query_id", "rank", F.col("tuple_id").alias(c)) for d, c in ((one, "p"), (other, "q")))
    return p.join(q, ["query_id", "rank"], "full").agg(F.count_if(~F.col("p").eqNullSafe(F.col("q"))).alias("n_mismatches"))


def excess(index: Index) -> DataFrame:
    """Survivors that no legal query can return: those without a run of rank K or better."""
    able = index.runs.select("tuple_id").distinct()
    return index.survivors.select("tuple_id").distinct().join(able, "tuple_id", "left_anti").agg(F.count("*").alias("excess"))


def merge_gap(points: DataFrame, spec, cap: int, v_max: int = 200) -> DataFrame:
    """Neighbouring strips merged: strip_id, the parts' vertices and those of the merged strip pruned anew. The sum is only a lower bound."""
    index = build(points, spec, cap, v_max)
    rows = sorted(index.strips.collect(), key=lambda r: r.x_from)
    from arrank.functions.dual import to_lines

    xs = [(r.lo_num, r.lo_den) for r in rows[::2]] + [(rows[-1].hi_num, rows[-1].hi_den)]
    lines = to_lines(points, spec)
    seeds = pruning.seeds(lines, xs, cap)
    merged = pruning.by_strip(lines, seeds)
    ends = {s.strip_id: (s.lo, s.hi) for s in seeds}

    def count(key, pdf):
        import numpy as np
        import pandas as pd

        a, b, ids = (pdf[c].to_numpy("int64") for c in ("a", "b", "tuple_id"))
        return pd.DataFrame({"strip_id": [key[0]], "merged": [kernel.count_vertices(a, b, ids, np.arange(len(a)), *ends[key[0]])[0]]})

    got = merged.groupBy("strip_id").applyInPandas(count, "strip_id bigint, merged bigint")
    parts = index.parts.sparkSession.createDataFrame([(i // 2, r.n_vertices) for i, r in enumerate(rows)], "strip_id bigint, v bigint").groupBy("strip_id").agg(F.sum("v").alias("parts"))
    return parts.join(got, "strip_id")


def skyband_size(points: DataFrame, k: int) -> DataFrame:
    return skyband.compute(points, k).agg(F.count("*").alias("skyband"))


def timed(what) -> tuple[float, object]:
    t = time.perf_counter()
    out = what()
    return time.perf_counter() - t, out


def timed_cycles(monitor) -> DataFrame:
    """cycle, rebuilt, update_s, query_s of a monitor's cycles so far."""
    return monitor.report().withColumnsRenamed({"update_seconds": "update_s", "query_seconds": "query_s"}).select("cycle", "rebuilt", "update_s", "query_s")


def rebuilds(monitor) -> DataFrame:
    """rebuilds and the seconds they took, the first build not counted."""
    again = F.col("rebuilt") & (F.col("cycle") > 0)
    return timed_cycles(monitor).agg(F.count_if(again).alias("rebuilds"), F.coalesce(F.sum(F.when(again, F.col("update_s"))), F.lit(0.0)).alias("rebuild_s"))


def plane_growth(now: Index, built: Index) -> DataFrame:
    """vertices of a plane index now and after its last build, and their ratio."""
    v = lambda i, c: maintain.strip_stats(i).select(F.col("vertices").alias(c))
    return v(now, "vertices").crossJoin(v(built, "built")).withColumn("growth", F.col("vertices") / F.greatest("built", F.lit(1)))
