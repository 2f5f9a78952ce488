"""Band queries: tuples among the k best for some (union) or for every (intersection) weight ratio of a range."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from arrank.operators.index import Index, KExceedsCap


def from_weight_ranges(w1: tuple[float, float], w2: tuple[float, float]) -> tuple[float, float]:
    """The band of abscissas of all weights w1, w2 in the given ranges."""
    return w2[0] / w1[1], w2[1] / w1[0]


def level(index: Index, k: int) -> DataFrame:
    """The k-level: tuple_id, x_from, x_to of the runs of rank k, from left to right."""
    return index.runs.where((F.col("rank") == k) & (F.col("x_to") > F.col("x_from"))).orderBy("x_from").select("tuple_id", "x_from", "x_to")


def query(index: Index, bands: DataFrame) -> DataFrame:
    """band_id, tuple_id of each band (band_id, x1, x2, k, mode 'union' or 'intersection'), its ends included.

    Between crossings the ranking stands still, so a union is what the runs of rank k or better hold that reach
    into the band; in an intersection they cover it without a gap. Ties at one abscissa count as in. Bands are cut
    at the frame, beyond which nothing crosses: a band that ends there, or at infinity, holds what it holds up to the
    frame. At 0 and at infinity themselves the tie of all lines of one height is settled as next to them. k above
    the index's cap is refused, and so is a band that ends before it begins.
    """
    most, wrong = bands.agg(F.max("k"), F.count_if((F.col("x1") > F.col("x2")) | (F.col("x2") < 0))).first()
    if most is not None and most > index.cap:
        raise KExceedsCap(f"k = {most}, the index keeps {index.cap}")
    if wrong:
        raise ValueError(f"{wrong} bands end before they begin")
    rows = index.strip_rows()
    first, last = min(r.x_from for r in rows), max(r.x_to for r in rows)
    cut_at = lambda c: F.least(F.greatest(F.col(c).cast("double"), F.lit(first)), F.lit(last))
    bands = bands.select("band_id", cut_at("x1").alias("x1"), cut_at("x2").alias("x2"), "k", "mode")
    runs = index.runs.where(F.col("x_to") >= F.col("x_from"))
    hit = runs.join(F.broadcast(bands), (F.col("x_from") <= F.col("x2")) & (F.col("x_to") >= F.col("x1")) & (F.col("rank") <= F.col("k")))
    clipped = hit.select("band_id", "tuple_id", "mode", "x1", "x2", F.greatest("x_from", "x1").alias("s"), F.least("x_to", "x2").alias("e"))
    order = Window.partitionBy("band_id", "tuple_id").orderBy("s")
    reach = F.max("e").over(order.rowsBetween(Window.unboundedPreceding, -1))
    holes = clipped.withColumn("hole", F.when(F.col("s") > F.coalesce(reach, F.col("x1")), 1).otherwise(0))
    each = holes.groupBy("band_id", "tuple_id", "mode", "x2").agg(F.sum("hole").alias("holes"), F.max("e").alias("end"))
    return each.where((F.col("mode") == "union") | ((F.col("holes") == 0) & (F.col("end") >= F.col("x2")))).select("band_id", "tuple_id")
