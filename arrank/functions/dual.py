"""The dual plane: a tuple is the line y = a x + b with a = hi2 - x2 and b = hi1 - x1, a query the abscissa w2 / w1.

The lower a line lies at the query's abscissa, the higher its tuple scores.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from arrank.functions.spec import RankSpec, score


def to_lines(points: DataFrame, spec: RankSpec) -> DataFrame:
    one, two = spec.attributes
    return points.select("tuple_id", (F.lit(two.hi) - F.col("x2")).alias("a"), (F.lit(one.hi) - F.col("x1")).alias("b"))


def to_points(lines: DataFrame, spec: RankSpec) -> DataFrame:
    one, two = spec.attributes
    return lines.select("tuple_id", (F.lit(one.hi) - F.col("b")).alias("x1"), (F.lit(two.hi) - F.col("a")).alias("x2"))


def collapse(lines: DataFrame, cap: int) -> DataFrame:
    """Of equal lines the ``cap`` of lowest id: no query of that many answers shows more."""
    w = Window.partitionBy("a", "b").orderBy("tuple_id")
    return lines.withColumn("n", F.row_number().over(w)).where(F.col("n") <= cap).drop("n")


def to_abscissa(w1: int, w2: int) -> float:
    """Infinite where w1 is 0: the ranking there is by the second attribute alone."""
    return w2 / w1 if w1 else float("inf")


def order_at(lines: DataFrame, w1: int, w2: int) -> DataFrame:
    """rank and tuple_id in upward order at the abscissa w2 / w1, without dividing."""
    height = F.lit(w2).cast("bigint") * F.col("a") + F.lit(w1).cast("bigint") * F.col("b")
    return lines.select(F.row_number().over(Window.orderBy(height, "tuple_id")).cast("bigint").alias("rank"), "tuple_id")


def check_equivalence(points: DataFrame, spec: RankSpec, w1: int, w2: int) -> DataFrame:
    """Ranks at which the order by score and the upward order name different tuples; none should be."""
    primal = points.select(F.row_number().over(Window.orderBy(score([w1, w2], ["x1", "x2"]).desc(), "tuple_id")).cast("bigint").alias("rank"), F.col("tuple_id").alias("by_score"))
    dual = order_at(to_lines(points, spec), w1, w2).withColumnRenamed("tuple_id", "by_height")
    return primal.join(dual, "rank", "full").where(~F.col("by_score").eqNullSafe(F.col("by_height")))


def frame(spec: RankSpec) -> tuple[tuple[int, int], tuple[int, int]]:
    """Fractions (num, den) left and right of every crossing: in integer units none lies below 1 / R2 or above R1."""
    one, two = spec.attributes
    return (1, 2 * two.range), (2 * one.range, 1)


def least_gap(points: DataFrame, column: str) -> DataFrame:
    """The least difference of two different values of an attribute, as gap."""
    values = points.select(F.col(column).alias("v")).distinct()
    # One running window over distinct values only; they are few where the gap matters.
    return values.select((F.col("v") - F.lag("v").over(Window.orderBy("v"))).alias("gap")).agg(F.min("gap").alias("gap"))
