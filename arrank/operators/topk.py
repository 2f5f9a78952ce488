"""Exhaustive baselines: one query by a partial sort, many by a partial rank per query."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from arrank.functions.spec import score


def one_group() -> Column:
    """Groups all rows into one; a bare literal would be taken for a column's number."""
    return F.lit(0).cast("bigint")


def names_of(points: DataFrame) -> list[str]:
    return [c for c in points.columns if c != "tuple_id"]


def scan(points: DataFrame, weights: tuple[int, ...], k: int) -> DataFrame:
    """rank, tuple_id and score of the k best tuples; ties go to the lower id. Each task keeps k rows."""
    best = points.select("tuple_id", score(list(weights), names_of(points)).alias("score")).orderBy(F.desc("score"), "tuple_id").limit(k)
    return best.select(F.row_number().over(Window.orderBy(F.desc("score"), "tuple_id")).cast("bigint").alias("rank"), "tuple_id", "score")


def projection_order(points: DataFrame, weights: tuple[int, ...]) -> DataFrame:
    """tuple_id and signed length of its projection on the weight vector; the order is that of the score."""
    norm = sum(w * w for w in weights) ** 0.5
    return points.select("tuple_id", (score(list(weights), names_of(points)) / F.lit(norm)).alias("distance"))


def query_weights(queries: DataFrame) -> list[Column]:
    return [F.col(c) for c in sorted((c for c in queries.columns if c[0] == "w" and c[1:].isdigit()), key=lambda c: int(c[1:]))]


def exact_scores(weights: list[int], columns: list[np.ndarray], most: list[int]) -> np.ndarray:
    """Linear scores in 64 bits of columns whose values are ``most`` at most; by Python's integers where the products could leave them, and an OverflowError where the score does."""
    if sum(abs(w) * m for w, m in zip(weights, most)) >= 1 << 63:
        return sum(w * c.astype(object) for w, c in zip(weights, columns)).astype(np.int64)
    out = columns[0] * np.int64(weights[0])
    for w, c in zip(weights[1:], columns[1:]):
        out += c * np.int64(w)
    return out


def scan_many(points: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, rank, tuple_id, score for every query (query_id, w1, w2, .., k). The queries are collected; each task holds k rows a query, so that the pairs of tuples and queries are neither sorted nor stored."""
    names, kind = names_of(points), queries.schema["query_id"].dataType
    found = queries.select("query_id", F.col("k").cast("bigint").alias("k"), *query_weights(queries)).collect()
    asked = [(r[0], r[1], [int(w) for w in r[2:]]) for r in found if r[1] and r[1] > 0]

    def local(batches):
        best = [(np.empty(0, np.int64), np.empty(0, np.int64)) for _ in asked]
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, *x = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            ends = [max(abs(int(c.min())), abs(int(c.max()))) for c in x]
            for i, (_, k, weights) in enumerate(asked):
                score, (held, most) = exact_scores(weights, x, ends), best[i]
                near = np.flatnonzero(score >= most[-1]) if len(most) == k else slice(None)
                held, most = np.concatenate([held, ids[near]]), np.concatenate([most, score[near]])
                if len(most) > k:
                    kept = np.flatnonzero(most >= np.partition(most, len(most) - k)[len(most) - k])
                    held, most = held[kept], most[kept]
                order = np.lexsort((held, ~most))[:k]
                best[i] = held[order], most[order]
        if any(len(held) for held, _ in best):
            n = [len(held) for held, _ in best]
            columns = pa.array([q for (q, _, _), m in zip(asked, n) for _ in range(m)], to_arrow_type(kind)), np.repeat([k for _, k, _ in asked], n), *(np.concatenate(c) for c in zip(*best))
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["query_id", "k", "tuple_id", "score"])

    own = points.select(F.col("tuple_id").cast("bigint").alias("tuple_id"), *(F.col(n).cast("bigint").alias(n) for n in names))
    return ranked(own.mapInArrow(local, f"query_id {kind.simpleString()}, k bigint, tuple_id bigint, score bigint"))


def ranked(scored: DataFrame) -> DataFrame:
    """The k best rows of each query among (query_id, k, tuple_id, score)."""
    most = Window.partitionBy("query_id").orderBy(F.desc("score"), "tuple_id")
    out = scored.withColumn("rank", F.row_number().over(most)).where(F.col("rank") <= F.col("k"))
    return out.select("query_id", F.col("rank").cast("bigint").alias("rank"), "tuple_id", "score")


def group_topk(df: DataFrame, group: str, order: list[Column], k: int) -> DataFrame:
    """The k first rows of each group."""
    w = Window.partitionBy(group).orderBy(*order)
    return df.withColumn("rank", F.row_number().over(w).cast("bigint")).where(F.col("rank") <= k)
