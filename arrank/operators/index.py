"""Rank-run indexes: one arrangement of all survivors (plane), or one for each strip (strip).

Building takes narrow passes over the tuples (K best at a few seed borders, then the pruning test, again for
strips in which too many survive) and one group per seed strip over the few survivors, which are split further
until each strip has at most v_max crossings. The index is one small table; many queries are answered by one join.
Its rows are, by kind: strip (of a plane the whole frame), line (survivors), run, border (the strips that prune for a
plane) and limit (the best by either attribute alone). An index for long answers keeps no runs (``runs=False``): a strip
has hardly more survivors than a query of its cap returns, so its lookup ranks the strip's survivors themselves.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Row, Window
from pyspark.sql import functions as F

from arrank.functions.dual import to_lines
from arrank.functions.spec import RankSpec
from arrank.operators import kernel as G
from arrank.operators import pruning, topk
from arrank.operators.borders import equi_angle, fraction_bits, placement_borders
from arrank.sources.store import cut

SCHEMA = (
    "kind string, strip_id bigint, tuple_id bigint, a bigint, b bigint, rank bigint, x_from double, x_to double, "
    "lo_num bigint, lo_den bigint, hi_num bigint, hi_den bigint, x_i double, y_i double, n_lines bigint, n_vertices bigint"
)
COLUMNS = [c.split()[0] for c in SCHEMA.split(", ")]


class KExceedsCap(ValueError):
    """A query asks for more answers than the index keeps."""


class PlaneTooLarge(ValueError):
    """One arrangement of so many lines would be too large; use strips."""


def _distinct(a, b, ids, cap):
    """Distinct lines, how many tuples each stands for (``cap`` at most), and those tuples."""
    order = np.lexsort((ids, b, a))
    a, b, ids = a[order], b[order], ids[order]
    new = np.flatnonzero(np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])])
    size = np.minimum(np.diff(np.r_[new, len(a)]), cap)
    return a[new], b[new], size, [ids[s : s + n] for s, n in zip(new, size)]


def _rows(strip_id, a, b, ids, s: G.Strip, cap) -> pd.DataFrame:
    """Rows of one strip: itself, its survivors, its runs."""
    da, db, size, members = _distinct(a[s.rows], b[s.rows], ids[s.rows], cap)
    runs, _ = G.rank_runs(da, db, size, s.lo, s.hi, cap) if len(da) else (G.Runs(), 0)
    line = np.array(runs.line, np.int64)
    times = size[line] if len(line) else np.empty(0, np.int64)
    rep = lambda v, t: np.repeat(np.array(v, t), times)
    frames = [
        pd.DataFrame({"kind": ["strip"], "strip_id": [strip_id], "lo_num": [s.lo[0]], "lo_den": [s.lo[1]], "hi_num": [s.hi[0]], "hi_den": [s.hi[1]], "x_i": [s.point[0]], "y_i": [s.point[1]], "n_lines": [len(s.rows)], "n_vertices": [s.vertices], "x_from": [G.as_float(s.lo)], "x_to": [G.as_float(s.hi)]}),
        pd.DataFrame({"kind": "line", "strip_id": strip_id, "tuple_id": ids[s.rows], "a": a[s.rows], "b": b[s.rows]}),
    ]
    if len(line):
        frames.append(
            pd.DataFrame({
                "kind": "run", "strip_id": strip_id, "tuple_id": np.concatenate([members[k] for k in line]), "a": np.repeat(da[line], times), "b": np.repeat(db[line], times),
                "rank": rep(runs.rank, np.int64), "x_from": rep(runs.start, float) * (1 - G.SLACK), "x_to": rep(runs.end, float) * (1 + G.SLACK),
            })
        )
    return pd.concat(frames, ignore_index=True).reindex(columns=COLUMNS).astype({c: "Int64" for c in COLUMNS if c not in ("kind", "x_from", "x_to", "x_i", "y_i")})


@dataclass
class Index:
    spec: RankSpec
    cap: int
    kind: str
    parts: DataFrame
    points: DataFrame
    options: dict = field(default_factory=dict)
    _strips: list | None = None

    def part(self, kind: str) -> DataFrame:
        return self.parts.where(F.col("kind") == kind)

    @property
    def strips(self) -> DataFrame:
        return self.part("strip").select("strip_id", "lo_num", "lo_den", "hi_num", "hi_den", "x_from", "x_to", "x_i", "y_i", "n_lines", "n_vertices")

    @property
    def survivors(self) -> DataFrame:
        return self.part("line").select("strip_id", "tuple_id", "a", "b")

    @property
    def runs(self) -> DataFrame:
        if not self.options.get("runs", True):
            raise ValueError("this index keeps no runs")
        return self.part("run").select("strip_id", "tuple_id", "a", "b", "rank", "x_from", "x_to")

    def strip_rows(self) -> list:
        """The strips from left to right, collected once: a few dozen, or thousands at most."""
        if self._strips is None:
            self._strips = sorted(self.strips.collect(), key=lambda r: (r.x_from, r.x_to))
        return self._strips

    def pruning_strips(self) -> list:
        """The strips whose borders prune: a strip index's own, or those kept with a plane."""
        if self.kind == "strip":
            return self.strip_rows()
        return sorted(self.part("border").collect(), key=lambda r: (r.x_from, r.x_to))

    def route(self, queries: DataFrame) -> DataFrame:
        """queries with the strip of each: the number of borders not right of w2 / w1, compared exactly. Abscissas beyond the frame go to the strips at its ends."""
        return queries.withColumn("strip_id", self.strip_at(F.col("w1"), F.col("w2")))

    def strip_at(self, w1: Column, w2: Column) -> Column:
        rows = self.strip_rows()
        d = lambda c: c.cast("decimal(19,0)")
        inner = F.array(*(F.struct(F.lit(r.lo_num).cast("bigint").alias("num"), F.lit(r.lo_den).cast("bigint").alias("den")) for r in rows[1:])) if len(rows) > 1 else None
        ids = F.array(*(F.lit(r.strip_id).cast("bigint") for r in rows))
        left = F.size(F.filter(inner, lambda b: d(w2) * d(b["den"]) >= d(b["num"]) * d(w1))) if len(rows) > 1 else F.lit(0)
        return F.element_at(ids, left + 1)

    def check_k(self, queries: DataFrame) -> None:
        most = queries.agg(F.max("k")).first()[0]
        if most is not None and most > self.cap:
            raise KExceedsCap(f"k = {most}, the index keeps {self.cap}")

    def lookup(self, queries: DataFrame) -> DataFrame:
        """query_id, rank, tuple_id, score of every query (query_id, w1, w2 in raw integer units, k).

        A join of the queries with the runs of their strips gives the tuples that can be meant; their exact
        scores settle rank and ties. Queries with a zero weight rank by one attribute, where ties are broken
        by id across any number of lines: the index keeps the best by each. One weight must be above zero.
        """
        self.check_k(queries)
        one, two = self.spec.attributes
        rows = self.strip_rows()
        ends = min(r.x_from for r in rows), max(r.x_to for r in rows)
        routed = self.route(queries).withColumn("x", F.least(F.greatest(F.col("w2") / F.nullif(F.col("w1"), F.lit(0)), F.lit(ends[0])), F.lit(ends[1])))
        # Zero weights: strips -1 and -2 are the limits' places.
        routed = routed.withColumn("strip_id", F.when(F.col("w2") <= 0, -1).when(F.col("w1") <= 0, -2).otherwise(F.col("strip_id")).cast("bigint")).withColumn("x", F.when(F.col("strip_id") < 0, 0.0).otherwise(F.col("x")))
        runs = self.parts.where(F.col("kind").isin("run" if self.options.get("runs", True) else "line", "limit")).select(F.col("strip_id").alias("run_strip"), "tuple_id", "a", "b", F.col("rank").alias("run_rank"), "x_from", "x_to")
        held = F.col("x").between(F.col("x_from"), F.col("x_to")) & (F.col("run_rank") <= F.col("k"))
        if not self.options.get("runs", True):
            held = F.col("run_rank").isNull() | (F.col("run_rank") <= F.col("k"))
        hit = routed.join(runs, (F.col("strip_id") == F.col("run_strip")) & held)
        hit = hit.select("query_id", "k", "tuple_id", ((F.lit(one.hi) - F.col("b")) * F.col("w1") + (F.lit(two.hi) - F.col("a")) * F.col("w2")).alias("score"))
        # A tuple may come by two runs that meet at the abscissa: both get one rank, and one goes, without another exchange.
        order = Window.partitionBy("query_id").orderBy(F.desc("score"), "tuple_id")
        ranked = hit.withColumn("rank", F.dense_rank().over(order).cast("bigint")).where(F.col("rank") <= F.col("k"))
        return ranked.select("query_id", "rank", "tuple_id", "score").dropDuplicates(["query_id", "rank"])

    def shoot(self, queries: DataFrame) -> DataFrame:
        """query_id, rank, tuple_id, steps: the walk through the half-edge plane of each query's strip; steps counts edges looked at."""
        from arrank.operators import halfedge

        self.check_k(queries)
        bounds = self.strips.select("strip_id", "lo_num", "lo_den", "hi_num", "hi_den")
        routed = self.route(queries).join(F.broadcast(bounds), "strip_id").withColumn("at_strip", F.col("strip_id") + 0).drop("strip_id")

        def walk(lines: pd.DataFrame, asked: pd.DataFrame) -> pd.DataFrame:
            out = []
            if len(asked) and len(lines):
                r = asked.iloc[0]
                lo, hi = Fraction(int(r.lo_num), int(r.lo_den)), Fraction(int(r.hi_num), int(r.hi_den))
                plane = halfedge.build({int(i): (int(a), int(b)) for i, a, b in zip(lines.tuple_id, lines.a, lines.b)}, lo, hi)
                for q in asked.itertuples():
                    x = min(max(Fraction(int(q.w2), int(q.w1)), lo), hi) if q.w1 else hi
                    found, steps = plane.shoot(x, int(q.k))
                    out += [(q.query_id, n + 1, t, steps) for n, t in enumerate(found)]
            return pd.DataFrame(out, columns=["query_id", "rank", "tuple_id", "steps"]).astype("int64")

        return self.survivors.groupBy("strip_id").cogroup(routed.groupBy("at_strip")).applyInPandas(walk, "query_id bigint, rank bigint, tuple_id bigint, steps bigint")

    def with_payload(self, results: DataFrame, source: DataFrame) -> DataFrame:
        """Results with the source's columns; only after ranking are these read."""
        keyed = source.withColumn("tuple_id", F.expr(self.spec.tuple_id).cast("bigint"))
        return keyed.join(F.broadcast(results), "tuple_id")


def _number(rows, kind: str) -> list[tuple]:
    return [tuple({"kind": kind, **r}.get(c) for c in COLUMNS) for r in rows]


#: Rows of a seed strip that one task takes on; strips in which more survive are split before.
CROWD = 3000


def build(
    points: DataFrame, spec: RankSpec, cap: int = 20, v_max: int = 1000, kind: str = "strip", inner: int = 7, cap_slope: bool = False, crowd: int = CROWD, plane_limit: int = 5000,
    placement: str = "half_split", buckets: int = 256, runs: bool = True,
) -> Index:
    """An index over points (tuple_id, x1, x2) for all queries of k <= cap.

    ``inner`` seed borders at equal angles start the placement; a seed strip in which more than ``crowd`` lines survive
    is split at its middle angle until none does, so that no task gets more, however large the buffer is (but where a
    strip has no room left). placement says how borders go on from there: 'half_split' at the median crossing, until
    each strip has at most v_max; 'full' the same from one strip of all tuples, for buffers of ``crowd`` tuples at
    most; 'equi_width', 'equi_depth', 'min_max' and 'v_opt' from a histogram of the crossings over ``buckets`` equal
    angles, cut for strips of v_max crossings (see borders.placement_borders). Without ``runs`` the seed strips stay as
    they are and nothing is arranged, so that no crossing is counted either; v_max and placement mean nothing then.
    """
    options = {"v_max": v_max, "inner": inner, "cap_slope": cap_slope, "crowd": crowd, "plane_limit": plane_limit, "placement": placement, "buckets": buckets, "runs": runs}
    if not runs:
        if kind != "strip":
            raise ValueError("a plane is its runs")
        own = build_deep(points, spec, [(0, 1)], cap, inner, cap_slope, crowd)[0][0]
        return Index(own.spec, cap, kind, own.parts, points, options, own._strips)
    lines = to_lines(points, spec)
    spark = points.sparkSession
    two = spec.attributes[1]
    bits, slope = fraction_bits(spec), float(two.range)
    xs = equi_angle(spec, 0 if placement == "full" else inner)
    found, counts, best = pruning.placed(lines, xs, cap, crowd, bits, cap_slope, slope, 0 if placement == "full" else 24)
    if placement == "full" and sum(counts.values()) > crowd:
        raise PlaneTooLarge(f"{sum(counts.values())} lines; placement 'full' arranges the whole buffer")
    most = v_max
    if placement not in ("half_split", "full"):
        xs = placement_borders(pruning.survivors(lines, found, cap), found, spec, placement, v_max, buckets)
        found, most = pruning.seeds(lines, xs, cap, cap_slope, slope), 1 << 62
    ends = {s.strip_id: (s.lo, s.hi) for s in found}

    def solve(key, pdf: pd.DataFrame) -> pd.DataFrame:
        a, b, ids = (pdf[c].to_numpy(np.int64) for c in ("a", "b", "tuple_id"))
        out = []
        for n, s in enumerate(G.split_until(a, b, ids, *ends[key[0]], cap, most, bits, cap_slope, slope, crowd)):
            out.append(_rows(key[0] * 1_000_000 + n, a, b, ids, s, cap))
        return pd.concat(out, ignore_index=True)

    held = pruning.survivors(lines, found, cap).groupBy("strip_id").applyInPandas(solve, SCHEMA)
    limits = [{"strip_id": -1 - i, "tuple_id": t, "a": a, "b": b, "rank": rank, "x_from": 0.0, "x_to": 0.0} for i, rank, t, a, b in best]
    parts = cut(held.unionByName(spark.createDataFrame(_number(limits, "limit"), SCHEMA)))
    index = Index(spec, cap, "strip", parts, points, options)
    if not index.strip_rows():  # no tuples at all
        lo, hi = equi_angle(spec, 0)
        empty = [{"strip_id": 0, "lo_num": lo[0], "lo_den": lo[1], "hi_num": hi[0], "hi_den": hi[1], "n_lines": 0, "n_vertices": 0, "x_from": G.as_float(lo), "x_to": G.as_float(hi)}]
        index = Index(spec, cap, "strip", spark.createDataFrame(_number(empty, "strip"), SCHEMA), points, options)
    return index if kind == "strip" else as_plane(index)


def build_deep(points: DataFrame, spec: RankSpec, pairs: list[tuple[int, int]], cap: int, inner: int = 7, cap_slope: bool = False, crowd: int = CROWD) -> tuple[list[Index], DataFrame]:
    """Indexes without runs over pairs of attributes, and the table that all lie in, with a column plane.

    All are built in the passes that one takes: the driver has as many plans, threads and compiled classes for eight
    attributes as for two. The strips' own rows are few; their n_vertices stay empty.
    """
    specs = [RankSpec(spec.tuple_id, (spec.attributes[i], spec.attributes[j])) for i, j in pairs]
    x = lambda i: F.col(f"x{i + 1}")
    lines = points.select("tuple_id", *(c for p, (i, j) in enumerate(pairs) for c in ((F.lit(spec.attributes[j].hi) - x(j)).alias(f"a{p}"), (F.lit(spec.attributes[i].hi) - x(i)).alias(f"b{p}"))))
    placed = pruning.placed_all(lines, [equi_angle(s, inner) for s in specs], cap, crowd, [fraction_bits(s) for s in specs], cap_slope, [float(s.attributes[1].range) for s in specs])
    # A strip's number is unique among all planes.
    place, rows, seeds = 1 << 20, [], []
    for p, (found, counts, best) in enumerate(placed):
        held = [s for s in found if counts[s.strip_id]]
        seeds += [(p, replace(s, strip_id=p * place + s.strip_id)) for s in held]
        own = [{"strip_id": (p * place + s.strip_id) * 1_000_000, "lo_num": s.lo[0], "lo_den": s.lo[1], "hi_num": s.hi[0], "hi_den": s.hi[1], "x_i": s.x, "y_i": s.y, "n_lines": counts[s.strip_id], "x_from": G.as_float(s.lo), "x_to": G.as_float(s.hi)} for s in held]
        if not own:  # no tuples at all
            lo, hi = equi_angle(specs[p], 0)
            own = [{"strip_id": p * place * 1_000_000, "lo_num": lo[0], "lo_den": lo[1], "hi_num": hi[0], "hi_den": hi[1], "n_lines": 0, "n_vertices": 0, "x_from": G.as_float(lo), "x_to": G.as_float(hi)}]
        limits = [{"strip_id": -1 - i, "tuple_id": t, "a": a, "b": b, "rank": rank, "x_from": 0.0, "x_to": 0.0} for i, rank, t, a, b in best]
        rows += [(*r, p) for r in _number(own, "strip") + _number(limits, "limit")]
    schema = f"{SCHEMA}, plane int"
    line = {"kind": F.lit("line"), "strip_id": F.col("strip_id") * 1_000_000, "tuple_id": F.col("tuple_id"), "a": F.col("a"), "b": F.col("b"), "plane": F.expr(f"strip_id DIV {place}")}
    kept = pruning.survivors(lines, [s for _, s in seeds], cap, [p for p, _ in seeds])
    kept = kept.select(*(line.get(c.split()[0], F.lit(None)).cast(c.split()[1]).alias(c.split()[0]) for c in schema.split(", ")))
    table = cut(kept.unionByName(points.sparkSession.createDataFrame(rows, schema)))
    options = {"inner": inner, "cap_slope": cap_slope, "crowd": crowd, "runs": False}
    strips = [sorted((Row(**dict(zip(COLUMNS, r))) for r in rows if r[0] == "strip" and r[-1] == p), key=lambda r: (r.x_from, r.x_to)) for p in range(len(pairs))]
    own = [points.select("tuple_id", x(i).alias("x1"), x(j).alias("x2")) for i, j in pairs]
    return [Index(s, cap, "strip", table.where(F.col("plane") == p).drop("plane"), own[p], options, strips[p]) for p, s in enumerate(specs)], table


def as_plane(index: Index) -> Index:
    """One arrangement of all survivors of a strip index, whose strips stay with it to prune."""
    spec, cap, limit = index.spec, index.cap, index.options.get("plane_limit", 5000)
    union = pruning.union(index.survivors)
    n = union.count()
    if n > limit:
        raise PlaneTooLarge(f"{n} survivors; one task would hold {n * (n - 1) // 2} crossings")
    lo, hi = equi_angle(spec, 0)

    def whole(pdf: pd.DataFrame) -> pd.DataFrame:
        a, b, ids = (pdf[c].to_numpy(np.int64) for c in ("a", "b", "tuple_id"))
        n, _ = G.count_vertices(a, b, ids, np.arange(len(a)), lo, hi)
        return _rows(0, a, b, ids, G.Strip(lo, hi, (np.nan, np.nan), np.arange(len(a)), n, len(a)), cap)

    borders = index.part("strip").withColumn("kind", F.lit("border"))
    new = union.groupBy(topk.one_group()).applyInPandas(whole, SCHEMA) if n else index.part("strip")
    return Index(spec, cap, "plane", cut(new.unionByName(borders).unionByName(index.part("limit"))), index.points, index.options)


def add_border(index: Index, x: G.X) -> Index:
    """The index with one more border: the strip that holds it becomes two, pruned anew; all others stay."""
    hit = [r for r in index.strips.collect() if Fraction(r.lo_num, r.lo_den) < Fraction(*x) < Fraction(r.hi_num, r.hi_den)]
    if not hit:
        return index
    r, cap = hit[0], index.cap
    slope, index_slope = float(index.spec.attributes[1].range), index.options.get("cap_slope", False)

    def halves(pdf: pd.DataFrame) -> pd.DataFrame:
        a, b, ids = (pdf[c].to_numpy(np.int64) for c in ("a", "b", "tuple_id"))
        out = []
        for n, (lo, hi) in enumerate((((r.lo_num, r.lo_den), x), (x, (r.hi_num, r.hi_den)))):
            point, kept = G.survivors_between(a, b, ids, np.arange(len(a)), lo, hi, cap, index_slope, slope)
            out.append(_rows(r.strip_id + (n << 40), a, b, ids, G.Strip(lo, hi, point, kept, G.count_vertices(a, b, ids, kept, lo, hi)[0], len(a)), cap))
        return pd.concat(out, ignore_index=True)

    new = index.survivors.where(F.col("strip_id") == r.strip_id).drop("strip_id").groupBy(topk.one_group()).applyInPandas(halves, SCHEMA)
    return Index(index.spec, cap, index.kind, cut(index.parts.where((F.col("strip_id") != r.strip_id) | (F.col("kind") == "limit")).unionByName(new)), index.points, index.options)
