"""Update cycles over a stored stream, with the method that answers as data: strip index, plane index, grid or scan.

A stream (tuple_id is the arrival number) is cut into panes that no window crosses. Panes are summarised where they lie,
all in one pass; what can be among the K best of a pane is all that goes on. Each setting (method, window, rate, k, ..)
is then one group that goes through its cycles in order: tuples expire and come, the method's structure follows, the
cycle's queries are answered. So a whole experiment is one job, its settings side by side, and the seconds of update
and queries are those of the methods alone.
"""

from __future__ import annotations

import bisect
import math
import time
from collections import deque
from dataclasses import asdict, dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.functions.dual import to_lines
from arrank.functions.spec import RankSpec
from arrank.operators import kernel as G
from arrank.operators.borders import equi_angle, fraction_bits
from arrank.operators.index import _distinct
from arrank.operators.maintain import Policy
from arrank.operators.pruning import between_borders
from arrank.streaming.windows import pane_survivors


@dataclass(frozen=True)
class Setting:
    """A run: method 'strip', 'plane', 'grid' or 'scan' over a window of n tuples of which step are replaced each cycle, m queries of k answers a cycle."""

    label: str
    method: str
    n: int
    step: int
    m: int = 32
    k: int = 20
    v_max: int = 1000
    g: int = 32
    inner: int = 7


class Scan:
    """Every query looks at every tuple."""

    def __init__(self, stream: "Stream", setting: Setting):
        self.s, self.k, self.alive = stream, setting.k, np.empty(0, np.int64)
        self.rebuilds, self.read = 0, 0

    def update(self, lo: int, mid: int, hi: int) -> None:
        """Rows lo .. hi of the stream are alive, those from mid on are new."""
        self.alive, self.read = np.arange(lo, hi), 0

    def candidates(self, w1: int, w2: int) -> np.ndarray:
        return self.alive

    def answer(self, w1: int, w2: int) -> tuple[np.ndarray, np.ndarray]:
        rows = self.candidates(w1, w2)
        best = rows[G.lowest(self.s.a[rows], self.s.b[rows], self.s.ids[rows], (w2, w1), self.k)]
        return best, (self.s.hi1 - self.s.b[best]) * w1 + (self.s.hi2 - self.s.a[best]) * w2

    def sizes(self) -> tuple[int, int, int]:
        """Strips, survivors and vertices."""
        return 0, len(self.alive), 0


class Grid(Scan):
    """Cells are visited from the best corner down, until no corner left reaches the k-th best so far."""

    def __init__(self, stream, setting):
        super().__init__(stream, setting)
        self.g, self.cells, self.now = setting.g, {}, (0, 0)
        g = setting.g
        self.c = np.minimum(g - 1, stream.b * g // stream.r1) * g + np.minimum(g - 1, stream.a * g // stream.r2)

    def update(self, lo, mid, hi):
        for i, c in enumerate(self.c[self.now[0] : min(lo, self.now[1])].tolist()):
            cell = self.cells[c]
            cell.popleft()
            if not cell:
                del self.cells[c]
        for i, c in enumerate(self.c[mid:hi].tolist()):
            self.cells.setdefault(c, deque()).append(mid + i)
        self.now, self.read = (lo, hi), hi - mid
        c = np.fromiter(self.cells, np.int64, len(self.cells))
        # A cell's best corner in the dual plane: the least a and b in it.
        self.keys, self.corner = c, (-(-(c % self.g) * self.s.r2 // self.g), -(-(c // self.g) * self.s.r1 // self.g))

    def answer(self, w1, w2):
        corner = self.corner[0] * w2 + self.corner[1] * w1
        order = np.argsort(corner, kind="stable")
        held, worst = np.empty(0, np.int64), None
        for c, y in zip(self.keys[order].tolist(), corner[order].tolist()):
            if worst is not None and y > worst:
                break
            rows = np.concatenate([held, np.fromiter(self.cells[c], np.int64, len(self.cells[c]))])
            held = rows[G.lowest(self.s.a[rows], self.s.b[rows], self.s.ids[rows], (w2, w1), self.k)]
            self.read += len(self.cells[c])
            if len(held) == self.k:
                worst = int(self.s.a[held[-1]]) * w2 + int(self.s.b[held[-1]]) * w1
        return held, (self.s.hi1 - self.s.b[held]) * w1 + (self.s.hi2 - self.s.a[held]) * w2

    def sizes(self):
        return len(self.cells), self.now[1] - self.now[0], 0


class Strips(Scan):
    """Borders' K best follow the window; pruning points and survivors follow them; strips that changed are arranged anew."""

    def __init__(self, stream, setting):
        super().__init__(stream, setting)
        self.setting, self.policy, self.xs, self.built = setting, Policy(setting.v_max), None, 0
        self.bits = fraction_bits(stream.spec)

    def build(self) -> None:
        s, k = self.s, self.k
        a, b, ids = s.a[self.alive], s.b[self.alive], s.ids[self.alive]
        strips, seeds = [], equi_angle(s.spec, self.setting.inner)
        for lo, hi in zip(seeds, seeds[1:]):
            _, rows = G.survivors_between(a, b, ids, np.arange(len(a)), lo, hi, k, False, 0.0)
            for p in G.split_until(a[rows], b[rows], ids[rows], lo, hi, k, self.setting.v_max, self.bits):
                strips.append(p)
        self.xs = [p.lo for p in strips] + [strips[-1].hi]
        self.members = [self.alive[G.lowest(a, b, ids, x, k)] for x in self.xs]
        self.strips = self.placed()
        self.rows = [self.alive[self.passing(p, self.alive)] for p in self.strips]
        self.arrange(range(len(self.rows)))
        self.read += 2 * len(self.alive)

    def placed(self):
        y = [None if len(m) < self.k else (int(self.s.a[m[-1]]) * x[0] + int(self.s.b[m[-1]]) * x[1]) / x[1] for m, x in zip(self.members, self.xs)]
        return between_borders(self.xs, y)

    def passing(self, strip, rows):
        return np.flatnonzero(G.passes(self.s.a[rows], self.s.b[rows], strip.x, strip.y)) if strip.x is not None else np.arange(len(rows))

    def arrangement(self, rows, lo, hi):
        s = self.s
        a, b, size, members = _distinct(s.a[rows], s.b[rows], rows, self.k)
        runs, n = G.rank_runs(a, b, size, lo, hi, self.k) if len(a) else (G.Runs(), 0)
        line = np.array(runs.line, np.int64)
        return np.array(runs.start, float) * (1 - G.SLACK), np.array(runs.end, float) * (1 + G.SLACK), line, np.array(runs.rank, np.int64), members, n

    def arrange(self, changed) -> None:
        held = getattr(self, "runs", [None] * len(self.rows))
        if len(held) != len(self.rows):
            held = [None] * len(self.rows)
        for i in changed:
            held[i] = self.arrangement(self.rows[i], self.xs[i], self.xs[i + 1])
        self.runs = held

    def vertices(self) -> list[int]:
        return [r[5] for r in self.runs]

    def update(self, lo, mid, hi):
        first = self.xs is None
        self.alive, self.read = np.arange(lo, hi), 0
        if first:
            self.build()
            self.built = sum(self.vertices())
            return
        s, fresh = self.s, np.arange(mid, hi)
        for i, x in enumerate(self.xs):
            m = self.members[i]
            kept = m[m >= lo]
            pool = np.concatenate([kept, fresh]) if len(kept) == len(m) and len(m) == self.k else self.alive
            self.read += len(pool)
            self.members[i] = pool[G.lowest(s.a[pool], s.b[pool], s.ids[pool], x, self.k)]
        old, self.strips, changed = self.strips, self.placed(), []
        for i, (was, now) in enumerate(zip(old, self.strips)):
            rows = self.rows[i]
            # On or below the old point and not steeper from the origin: only old survivors and new tuples can pass.
            inner = now.x is not None and was.x is not None and now.y <= was.y and now.y * was.x <= was.y * now.x
            pool = np.concatenate([rows[rows >= lo], fresh]) if inner else self.alive
            self.read += len(pool)
            new = pool[self.passing(now, pool)]
            if len(new) != len(rows) or (new != rows).any():
                self.rows[i] = new
                changed.append(i)
        self.arrange(changed)
        v = np.array(self.vertices(), float)
        stats = {"mean": v.mean(), "cv": v.std() / v.mean() if v.mean() else 0.0, "vertices": v.sum(), "built": self.built}
        if self.policy.should_rebuild(self.setting.method, stats):
            self.rebuilds += 1
            self.build()
            self.built = sum(self.vertices())

    def at(self, w1, w2) -> int:
        return min(max(bisect.bisect_right(self.xs, 0, key=lambda x: x[0] * w1 - w2 * x[1]) - 1, 0), len(self.xs) - 2)

    def candidates(self, w1, w2):
        i = self.at(w1, w2)
        start, end, line, rank, members, _ = self.runs[i]
        x = min(max(w2 / w1, G.as_float(self.xs[0])), G.as_float(self.xs[-1]))
        hit = np.unique(line[(start <= x) & (x <= end) & (rank <= self.k)])
        return np.concatenate([members[k] for k in hit]) if len(hit) else np.empty(0, np.int64)

    def sizes(self):
        return len(self.rows), len(np.unique(np.concatenate(self.rows))), int(sum(self.vertices()))


class Plane(Strips):
    """The same borders prune, but all survivors are in one arrangement."""

    def arrange(self, changed):
        if changed:
            self.runs = [self.arrangement(np.unique(np.concatenate(self.rows)), self.xs[0], self.xs[-1])]

    def at(self, w1, w2):
        return 0


METHODS = {"scan": Scan, "grid": Grid, "strip": Strips, "plane": Plane}


@dataclass
class Stream:
    """A stream's tuples in order of arrival, as lines."""

    ids: np.ndarray
    a: np.ndarray
    b: np.ndarray
    spec: RankSpec

    def __post_init__(self):
        one, two = self.spec.attributes
        self.hi1, self.hi2, self.r1, self.r2 = one.hi, two.hi, one.range, two.range


def windows_of(first: int, last: int, n: int, step: int) -> list[tuple[int, int]]:
    """Arrival numbers [lo, hi) of each cycle: the window fills, then step numbers a cycle to the end, where the last window ends."""
    cycles = 1 + max(0, -((first + n - 1 - last) // step))
    ends = [min(first + n + c * step, last + 1) for c in range(cycles)]
    return [(hi - n, hi) for hi in ends]


_OUT = (
    "setting bigint, cycle bigint, query_id bigint, rank bigint, tuple_id bigint, score bigint, strips bigint, survivors bigint, vertices bigint, rebuilds bigint, rows_read bigint, update_seconds double, query_seconds double"
)


def replay(points: DataFrame, spec: RankSpec, settings: list[Setting], weights: list[tuple[int, int]], answers: bool = False, panes: bool = True) -> DataFrame:
    """One row a cycle of each setting: label, method, the setting's numbers, strips (cells of a grid), survivors, vertices, rebuilds so far, rows read, seconds, n_answers and checksum.

    checksum is the sum of (query_id + 1) * rank * (tuple_id mod 9973) over the cycle's answers: methods that agree have
    the same. With answers the rows are the answers themselves (label, method, cycle, query_id, rank, tuple_id, score).
    weights are raw and above zero; a setting of m queries takes the first m, over and over. Without panes every
    setting's group holds the whole stream, not the panes' summaries: to compare methods by the size of the buffer,
    not for streams larger than a task.
    """
    spark = points.sparkSession
    first, last = points.agg(F.min("tuple_id"), F.max("tuple_id")).first()
    plan = list(enumerate(settings))
    reduced = None
    for n, step, k in sorted({(s.n, s.step, s.k) for s in settings}) if first is not None else ():
        # No window crosses a pane: all but the last begin and end on a grid of the greatest common divisor.
        edge, width = max(first, last + 1 - n), math.gcd(n, step)
        pane = F.expr(f"((tuple_id - {first}) DIV {width}) * 2 + CAST(tuple_id >= {edge} AS INT)").cast("bigint")
        own = to_lines(points, spec)
        own = pane_survivors(own.withColumn("p", pane), "p", spec, k) if panes else own
        ids = F.array(*(F.lit(i).cast("bigint") for i, s in plan if (s.n, s.step, s.k) == (n, step, k)))
        own = own.select(F.explode(ids).alias("setting"), "tuple_id", "a", "b")
        reduced = own if reduced is None else reduced.unionByName(own)
    if reduced is None:
        reduced = spark.createDataFrame([], "setting bigint, tuple_id bigint, a bigint, b bigint")

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        setting = settings[key[0]]
        pdf = pdf.sort_values("tuple_id")
        stream = Stream(*(pdf[c].to_numpy(np.int64) for c in ("tuple_id", "a", "b")), spec)
        method, out, mid = METHODS[setting.method](stream, setting), [], 0
        asked = [weights[q % len(weights)] for q in range(setting.m)]
        for c, (low, high) in enumerate(windows_of(first, last, setting.n, setting.step)):
            lo, hi = np.searchsorted(stream.ids, [low, high])
            began = time.perf_counter()
            method.update(int(lo), max(mid, int(lo)), int(hi))
            updated = time.perf_counter()
            got = [method.answer(w1, w2) for w1, w2 in asked]
            done = time.perf_counter()
            mid = int(hi)
            query, rank = np.repeat(np.arange(len(got)), [len(g) for g, _ in got]), np.concatenate([np.arange(len(g)) + 1 for g, _ in got])
            found, score = stream.ids[np.concatenate([g for g, _ in got])], np.concatenate([s for _, s in got])
            if answers:
                out.append(pd.DataFrame({"cycle": c, "query_id": query, "rank": rank, "tuple_id": found, "score": score}))
            else:
                strips, survivors, vertices = method.sizes()
                total = int(((query + 1) * rank * (found % 9973)).sum())
                out.append(pd.DataFrame({
                    "cycle": [c], "query_id": [len(found)], "score": [total], "strips": [strips], "survivors": [survivors], "vertices": [vertices], "rebuilds": [method.rebuilds],
                    "rows_read": [method.read], "update_seconds": [updated - began], "query_seconds": [done - updated],
                }))
        return pd.concat(out).assign(setting=key[0]).reindex(columns=[c.split()[0] for c in _OUT.split(", ")])

    names = spark.createDataFrame([(i, *asdict(s).values()) for i, s in plan], "setting bigint, label string, method string, n bigint, step bigint, m bigint, k bigint, v_max bigint, g bigint, inner bigint")
    # A part for each setting: they run side by side.
    got = reduced.repartition(max(1, len(settings)), "setting").groupBy("setting").applyInPandas(run, _OUT).join(F.broadcast(names), "setting")
    if answers:
        return got.select("label", "method", "cycle", "query_id", "rank", "tuple_id", "score")
    return got.select(
        "label", "method", "n", "step", "m", "k", "v_max", "g", "cycle", "strips", "survivors", "vertices", "rebuilds", "rows_read", "update_seconds", "query_seconds", F.col("query_id").alias("n_answers"), F.col("score").alias("checksum")
    )


def summary(cycles: DataFrame) -> DataFrame:
    """A row a setting: its cycles, seconds of updates and queries and of both, and what was kept and read on average."""
    return cycles.groupBy("label", "method", "n", "step", "m", "k", "v_max", "g").agg(
        F.count("*").alias("cycles"), F.sum("update_seconds").alias("update_seconds"), F.sum("query_seconds").alias("query_seconds"), F.sum(F.col("update_seconds") + F.col("query_seconds")).alias("seconds"),
        F.avg("survivors").alias("survivors"), F.avg("vertices").alias("vertices"), F.max("rebuilds").alias("rebuilds"), F.avg("rows_read").alias("rows_read"),
        F.sum("n_answers").cast("bigint").alias("n_answers"), F.sum("checksum").cast("bigint").alias("checksum"),
    )
