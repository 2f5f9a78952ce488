"""Upkeep of an index: which tuples come and go, which strips change, when to rebuild."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.functions.dual import to_lines
from arrank.functions.spec import DomainViolation
from arrank.operators import kernel as G
from arrank.operators import pruning
from arrank.operators.borders import LIMITS, heights_at, kth
from arrank.operators.index import SCHEMA, Index, _number, _rows, as_plane, build
from arrank.sources.store import cut


def diff(old: DataFrame, new: DataFrame, keys: tuple[str, ...] = ("strip_id", "tuple_id")) -> DataFrame:
    """keys and op: '+' for rows only in new, '-' for rows only in old."""
    keys = list(keys)
    gone = old.select(*keys).join(new.select(*keys), keys, "left_anti").withColumn("op", F.lit("-"))
    return new.select(*keys).join(old.select(*keys), keys, "left_anti").withColumn("op", F.lit("+")).unionByName(gone)


@dataclass(frozen=True)
class Policy:
    """Rebuild when a strip index's mean vertices exceed ``mean`` times v_max or their variation ``cv``, a plane's ``growth`` times those after its last build."""

    v_max: int = 1000
    mean: float = 1.5
    cv: float = 2.5
    growth: float = 3.0

    def should_rebuild(self, kind: str, stats: dict) -> bool:
        if kind == "plane":
            return stats["vertices"] > self.growth * max(1, stats["built"])
        return stats["mean"] > self.mean * self.v_max or stats["cv"] > self.cv


def strip_stats(index: Index) -> DataFrame:
    """strips, vertices, mean and cv (coefficient of variation) of the vertices per strip, and the most."""
    v = F.col("n_vertices")
    return index.strips.agg(F.count("*").alias("strips"), F.sum(v).alias("vertices"), F.avg(v).alias("mean"), F.coalesce(F.stddev_pop(v) / F.nullif(F.avg(v), F.lit(0.0)), F.lit(0.0)).alias("cv"), F.max(v).alias("most"))


def refresh_borders(index: Index, lines: DataFrame, gone: DataFrame | None = None, fresh: DataFrame | None = None, members: DataFrame | None = None) -> DataFrame:
    """border_id, rank, tuple_id, a, b of all borders after an update; the two beyond the last are the limits, of zero weights.

    With the old members (the K best of each border), what expired and what came, only borders that lost a member
    look at the buffer again; the others choose among their members and the new lines.
    """
    xs = [*borders_of(index), *LIMITS]
    if members is None:
        return kth(lines, xs, index.cap)
    alive = members.join(gone.select("tuple_id"), "tuple_id", "left_anti")
    lost = [r[0] for r in members.join(gone.select("tuple_id"), "tuple_id", "left_semi").select("border_id").distinct().collect()]
    whole = [i for i in range(len(xs)) if i not in lost]
    out = kth(alive.select("tuple_id", "a", "b").unionByName(fresh.select("tuple_id", "a", "b")).distinct(), xs, index.cap).where(F.col("border_id").isin(whole)) if whole else None
    if lost:
        again = kth(lines, [xs[i] for i in lost], index.cap)
        number = F.element_at(F.array(*(F.lit(i).cast("bigint") for i in lost)), (F.col("border_id") + 1).cast("int"))
        again = again.withColumn("border_id", number).select("border_id", "rank", "tuple_id", "a", "b")
        out = again if out is None else out.unionByName(again)
    return out


def borders_of(index: Index) -> list[G.X]:
    rows = index.pruning_strips()
    return [(r.lo_num, r.lo_den) for r in rows] + [(rows[-1].hi_num, rows[-1].hi_den)]


def outside(lines: DataFrame, index: Index) -> DataFrame:
    """Lines of tuples beyond the declared domain: with them the pruning rules do not hold."""
    one, two = index.spec.attributes
    return lines.where(~F.col("b").between(0, one.range) | ~F.col("a").between(0, two.range))


@dataclass
class Update:
    """index over the buffer as it is now; change of its survivors; members of its borders; strips that were filled from the buffer, the others from old survivors and what came; and how many rows both were."""

    index: Index
    change: DataFrame
    members: DataFrame
    reread: int
    rows_read: int


def update(index: Index, points: DataFrame, members: DataFrame | None = None, gone: DataFrame | None = None, fresh: DataFrame | None = None) -> Update:
    """The index over the buffer as it is now. points are the buffer; gone and fresh (lines) what left and what came since, if known.

    Borders stay where they are; their K best, the pruning points and survivors follow the buffer. A strip whose new
    point lies on or below the old one, and not steeper from the origin, can only keep old survivors and gain new
    tuples; the others look at the buffer again, and so do those that hold K equal lines of which one may have gone.
    Only strips whose survivors changed are arranged anew; a strip without survivors stays, empty. Tuples beyond the
    domain raise DomainViolation: the rules for pruning would not hold.
    """
    lines = to_lines(points, index.spec)
    if not outside(lines if fresh is None else fresh, index).isEmpty():
        raise DomainViolation("tuples beyond the index's domain: rebuild with a wider one")
    old, cap = index.pruning_strips(), index.cap
    xs = borders_of(index)
    members = cut(refresh_borders(index, lines, gone, fresh, members))
    found = members.collect()
    y = heights_at([r for r in found if r.border_id < len(xs)], xs, cap)
    strips = [pruning.Seed(r.strip_id, s.lo, s.hi, s.x, s.y) for r, s in zip(old, pruning.between_borders(xs, y, index.options.get("cap_slope", False), float(index.spec.attributes[1].range)))]
    survivors = index.survivors
    if gone is None or fresh is None:
        inner = []
    else:
        full = {r[0] for r in survivors.groupBy("strip_id", "a", "b").count().where(F.col("count") >= cap).select("strip_id").distinct().collect()}
        inner = [s for r, s in zip(old, strips) if not (full if index.kind == "plane" else r.strip_id in full) and _within(s, r.x_i, r.y_i)]
    outer = [s for s in strips if s not in inner]
    rows_read, alive = 0, None
    if inner:
        held = survivors.select("tuple_id", "a", "b").distinct().join(gone.select("tuple_id"), "tuple_id", "left_anti").unionByName(fresh.select("tuple_id", "a", "b")).distinct()
        rows_read, alive = held.count(), pruning.survivors(held, inner, cap)
    if outer:
        rows_read += lines.count()
        more = pruning.survivors(lines, outer, cap)
        alive = more if alive is None else alive.unionByName(more)
    alive = cut(alive)
    now = alive if index.kind == "strip" else pruning.union(alive).withColumn("strip_id", F.lit(0).cast("bigint"))
    change = cut(diff(survivors, now))
    best = [{"strip_id": len(xs) - 1 - r.border_id, "tuple_id": r.tuple_id, "a": r.a, "b": r.b, "rank": r["rank"], "x_from": 0.0, "x_to": 0.0} for r in found if r.border_id >= len(xs)]
    spark = points.sparkSession
    limits = spark.createDataFrame(_number(best, "limit"), SCHEMA)
    moved = lambda r, s: {**r.asDict(), "x_i": s.x, "y_i": s.y}
    if index.kind == "plane":
        borders = spark.createDataFrame(_number([moved(r, s) for r, s in zip(old, strips)], "border"), SCHEMA)
        kept = index.parts.where(F.col("kind").isin("strip", "line", "run"))
        if not change.isEmpty():
            base = Index(index.spec, cap, "strip", alive.withColumn("kind", F.lit("line")).unionByName(index.part("strip"), allowMissingColumns=True), points, index.options)
            kept = as_plane(base).parts.where(F.col("kind").isin("strip", "line", "run"))
        parts = cut(kept.select(*index.parts.columns).unionByName(borders).unionByName(limits))
        return Update(Index(index.spec, cap, "plane", parts, points, index.options), change, members, len(outer), rows_read)
    touched = [r[0] for r in change.select("strip_id").distinct().collect()]
    ends = {s.strip_id: s for s in strips}

    def again(key, pdf: pd.DataFrame) -> pd.DataFrame:
        s = ends[key[0]]
        a, b, ids = (pdf[c].to_numpy(np.int64) for c in ("a", "b", "tuple_id"))
        rows = np.arange(len(a))
        n, _ = G.count_vertices(a, b, ids, rows, s.lo, s.hi)
        return _rows(s.strip_id, a, b, ids, G.Strip(s.lo, s.hi, (s.x if s.x is not None else np.inf, s.y if s.y is not None else np.inf), rows, n, len(a)), cap)

    filled = {r[0] for r in alive.where(F.col("strip_id").isin(touched)).select("strip_id").distinct().collect()} if touched else set()
    new = alive.where(F.col("strip_id").isin(list(filled))).groupBy("strip_id").applyInPandas(again, SCHEMA)
    rows = [{**moved(r, s), "n_lines": 0, "n_vertices": 0} if r.strip_id in touched else moved(r, s) for r, s in zip(old, strips) if r.strip_id not in filled]
    same = index.parts.where(F.col("kind").isin("line", "run") & ~F.col("strip_id").isin(touched))
    parts = cut(same.unionByName(new).unionByName(spark.createDataFrame(_number(rows, "strip"), SCHEMA)).unionByName(limits))
    return Update(Index(index.spec, cap, "strip", parts, points, index.options), change, members, len(outer), rows_read)


def _within(s: pruning.Seed, x: float | None, y: float | None) -> bool:
    """Whether what passes the strip's new point passes the old one (x, y) surely."""
    if s.x is None or x is None or y is None or not (np.isfinite(x) and np.isfinite(y)):
        return False
    return s.y <= y and s.y * x <= y * s.x


def rebuild(index: Index, points: DataFrame, v_max: int | None = None, spec=None) -> Index:
    """New borders and a new index over the buffer as it is, with the options of the old one; spec where the domain has changed."""
    options = dict(index.options)
    if v_max is not None:
        options["v_max"] = v_max
    return build(points, spec or index.spec, index.cap, kind=index.kind, **options)
