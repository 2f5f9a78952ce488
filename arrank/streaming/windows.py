"""Sliding windows over a stream, panes that can be merged, and update cycles."""

from __future__ import annotations

import json
import time
import uuid
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from arrank.functions.dual import to_lines
from arrank.functions.spec import DomainViolation, RankSpec
from arrank.operators import kernel as G
from arrank.operators import maintain
from arrank.operators.borders import LIMITS, equi_angle
from arrank.operators.index import Index, build
from arrank.sources.store import drop_folders, save_index, scratch, shared_folder


@dataclass(frozen=True)
class CountWindow:
    """The newest n tuples by arrival number."""

    n: int

    def alive(self, points: DataFrame, arrival: str, newest: int) -> DataFrame:
        return points.where((F.col(arrival) > newest - self.n) & (F.col(arrival) <= newest))


@dataclass(frozen=True)
class TimeWindow:
    """Tuples whose time, a whole number of some unit, lies within a period before the newest."""

    days: int

    @property
    def n(self) -> int:
        return self.days

    def alive(self, points: DataFrame, day: str, newest: int) -> DataFrame:
        return points.where((F.col(day) > newest - self.days) & (F.col(day) <= newest))


def pane_survivors(lines: DataFrame, pane: str, spec: RankSpec, cap: int, inner: int = 15) -> DataFrame:
    """pane, tuple_id, a, b: what can be among the K best of its own pane for some query, zero weights included.

    A tuple among the K best of a union of panes is so in its pane; so panes are summarised alone, windows are unions
    of summaries, and a pane expires by being dropped. By the same rule each task first prunes what it has of a pane,
    and only what is left is sent to its pane's group. The borders are common to all panes.
    """
    xs = equi_angle(spec, inner)

    def kept(a, b, ids):
        keep = [G.lowest(a, b, ids, x, cap) for x in LIMITS]
        for lo, hi in zip(xs, xs[1:]):
            keep.append(G.survivors_between(a, b, ids, np.arange(len(a)), lo, hi, cap, False, 0.0)[1])
        return np.unique(np.concatenate(keep))

    def prune(batches):
        held: dict[int, list] = {}

        def compact(pane):
            ids, a, b = (np.concatenate(c) for c in zip(*held[pane]))
            rows = kept(a, b, ids)
            held[pane] = [(ids[rows], a[rows], b[rows])]

        for batch in batches:
            panes, ids, a, b = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            order = np.argsort(panes, kind="stable")
            at = np.flatnonzero(np.r_[True, np.diff(panes[order]) != 0]) if len(panes) else []
            for i, j in zip(at, np.r_[at[1:], len(panes)].astype(np.int64) if len(panes) else []):
                own = order[i:j]
                held.setdefault(int(panes[own[0]]), []).append((ids[own], a[own], b[own]))
                if len(held[int(panes[own[0]])]) > 8:
                    compact(int(panes[own[0]]))
        for pane in held:
            compact(pane)
            ids, a, b = held[pane][0]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), pane, np.int64)), pa.array(ids), pa.array(a), pa.array(b)], names=["pane", "tuple_id", "a", "b"])

    schema = "pane bigint, tuple_id bigint, a bigint, b bigint"
    own = lines.select(F.col(pane).cast("bigint").alias("pane"), "tuple_id", "a", "b").mapInArrow(prune, schema)
    return own.repartition("pane").mapInArrow(prune, schema)


def answer_panes(panes: DataFrame, spec: RankSpec, queries: DataFrame, windows: DataFrame) -> DataFrame:
    """cycle, query_id, rank, tuple_id, score for each window (cycle, first, last pane), from pane summaries alone."""
    from pyspark.sql import Window

    hit = panes.join(F.broadcast(windows), F.col("pane").between(F.col("first"), F.col("last")))
    one, two = spec.attributes
    scored = hit.crossJoin(F.broadcast(queries)).select("cycle", "query_id", "k", "tuple_id", ((F.lit(one.hi) - F.col("b")) * F.col("w1") + (F.lit(two.hi) - F.col("a")) * F.col("w2")).alias("score"))
    order = Window.partitionBy("cycle", "query_id").orderBy(F.desc("score"), "tuple_id")
    return scored.withColumn("rank", F.row_number().over(order).cast("bigint")).where(F.col("rank") <= F.col("k")).select("cycle", "query_id", "rank", "tuple_id", "score")


@dataclass
class Monitor:
    """An index, strip or plane, kept over a count or time window while batches arrive, with its results and the record of each cycle.

    Batches have tuple_id, x1, x2 and ``at``, the arrival number or time that the window goes by (tuple_id where it is
    missing). A row that is outside the window when it comes is late: it is counted and dropped. A row beyond the
    declared domain is, by ``beyond``: 'widen', taken in after the domain was widened and the index built anew;
    'drop', counted and dropped; 'raise', a DomainViolation. An id that came before in the same batch counts once.

    log: cycle, whether it rebuilt, seconds of the update and of the queries, rows that came late, rows beyond the
    domain, and rows read to renew the survivors.

    Each batch is a pane in the shared folder: its rows, and its summary (pane_survivors). A cycle reads the summaries
    of the panes that are whole in the window, the rows of one that the window cuts, and no dead pane, which is
    deleted. After each cycle index, borders' members and state are stored under its number; a monitor given the
    folder of an earlier one goes on from there, and a batch that is replayed is recognised and changes nothing.
    """

    spark: SparkSession
    spec: RankSpec
    queries: DataFrame
    window: CountWindow | TimeWindow
    cap: int = 20
    v_max: int = 1000
    policy: maintain.Policy | None = None
    kind: str = "strip"
    beyond: str = "widen"
    folder: str | None = None
    index: Index | None = None
    done: int = -1
    rebuilds: int = 0
    log: list = field(default_factory=list)

    def __post_init__(self):
        self.policy = self.policy or maintain.Policy(self.v_max)
        self.members, self.newest, self.built, self.panes_of = None, None, 0, {}
        if self.folder is None:
            self.folder = f"{shared_folder(self.spark)}/window-{uuid.uuid4().hex}"
        else:
            self._restore()

    # --- state ------------------------------------------------------------------------------

    def _restore(self) -> None:
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/state")
        if not path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(path):
            return
        row = self.spark.read.text(f"{self.folder}/state").orderBy(F.desc("batch")).first()
        state = json.loads(row.value)
        self.done, self.newest, self.rebuilds, self.built = state["done"], state["newest"], state["rebuilds"], state["built"]
        self.panes_of = {int(n): tuple(v) for n, v in state["panes"].items()}
        self.log = [tuple(r) for r in state["log"]]
        self.spec = replace(self.spec, attributes=tuple(replace(a, lo=lo, hi=hi) for a, (lo, hi) in zip(self.spec.attributes, state["domain"])))
        if state["indexed"]:
            self._load(state["options"])

    def _load(self, options: dict) -> None:
        parts = self.spark.read.parquet(f"{self.folder}/index/index_version={self.done}")
        self.index = Index(self.spec, self.cap, self.kind, parts, self.buffer(), options)
        members = f"{self.folder}/members/index_version={self.done}"
        self.members = self.spark.read.parquet(members)

    def _save(self, number: int, members: DataFrame) -> None:
        save_index(self.index.parts, f"{self.folder}/index", number)
        save_index(members, f"{self.folder}/members", number)

    def _save_state(self) -> None:
        state = {
            "done": self.done, "newest": self.newest, "rebuilds": self.rebuilds, "built": self.built, "panes": self.panes_of, "log": self.log, "indexed": self.index is not None,
            "domain": [(a.lo, a.hi) for a in self.spec.attributes], "options": self.index.options if self.index else {},
        }
        self.spark.createDataFrame([(json.dumps(state),)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.folder}/state/batch={self.done}")

    # --- buffer -----------------------------------------------------------------------------

    def _read(self, panes: list[tuple[str, int]]) -> DataFrame:
        schema = "tuple_id bigint, x1 bigint, x2 bigint, at bigint"
        if not panes:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(*(f"{self.folder}/{what}/batch={n}" for what, n in panes))

    def buffer(self) -> DataFrame:
        """What can be among the best of the window: summaries of whole panes and the rows alive of one that is cut."""
        edge = self.newest - self.window.n
        whole = [("summaries", n) for n, (low, top) in self.panes_of.items() if low > edge]
        part = [("panes", n) for n, (low, top) in self.panes_of.items() if low <= edge < top]
        rows = self._read(whole)
        return (rows.unionByName(self.window.alive(self._read(part), "at", self.newest)) if part else rows).drop("at")

    def expired(self, before: int) -> DataFrame:
        """Rows that were in the window when ``before`` was the newest, and are not now."""
        old, edge = before - self.window.n, self.newest - self.window.n
        return self._read([("panes", n) for n, (low, top) in self.panes_of.items() if top > old and low <= edge]).where((F.col("at") > old) & (F.col("at") <= edge))

    def _widen(self, x: list) -> None:
        self.spec = replace(self.spec, attributes=tuple(replace(a, lo=min(a.lo, lo), hi=max(a.hi, hi)) for a, (lo, hi) in zip(self.spec.attributes, x)))

    # --- a cycle ----------------------------------------------------------------------------

    def on_batch(self, batch: DataFrame, number: int) -> None:
        """For foreachBatch: takes a batch in, evicts, updates or rebuilds, and answers the queries of the cycle."""
        if number <= self.done:
            return
        began = time.perf_counter()
        with scratch(self.spark):
            self._cycle(batch, number, began)

    def _cycle(self, batch: DataFrame, number: int, began: float) -> None:
        before = self.newest
        own = (batch if "at" in batch.columns else batch.withColumn("at", F.col("tuple_id"))).select("tuple_id", "x1", "x2", F.col("at").cast("bigint").alias("at")).dropDuplicates(["tuple_id"])
        own.write.mode("overwrite").parquet(f"{self.folder}/arrived/batch={number}")
        own = self._read([("arrived", number)])
        n, top = own.agg(F.count("*"), F.max("at")).first()
        if not n:
            return self._finish(number, False, began, began, 0, 0, 0)
        newest = top if before is None else max(top, before)
        one, two = self.spec.attributes
        inside = F.col("x1").between(one.lo, one.hi) & F.col("x2").between(two.lo, two.hi)
        in_time = self.window.alive(own, "at", newest)
        low, high, x1lo, x1hi, x2lo, x2hi, live, beyond = in_time.agg(F.min("at"), F.max("at"), F.min("x1"), F.max("x1"), F.min("x2"), F.max("x2"), F.count("*"), F.count_if(~inside)).first()
        if beyond and self.beyond == "raise":
            raise DomainViolation(f"{beyond} rows of batch {number}")
        if beyond and self.beyond == "drop":
            in_time = in_time.where(inside)
            low, high, kept = in_time.agg(F.min("at"), F.max("at"), F.count("*")).first()
        else:
            kept = live
        widened = bool(beyond) and self.beyond == "widen"
        if widened:
            self._widen([(x1lo, x1hi), (x2lo, x2hi)])
        self.newest = newest
        if kept:
            in_time.write.mode("overwrite").parquet(f"{self.folder}/panes/batch={number}")
            rows = self._read([("panes", number)])
            summary = pane_survivors(to_lines(rows, self.spec).withColumn("p", F.lit(0)), "p", self.spec, self.cap).select("tuple_id")
            rows.join(summary, "tuple_id", "left_semi").coalesce(1).write.mode("overwrite").parquet(f"{self.folder}/summaries/batch={number}")
            self.panes_of[number] = (low, high)
        points, read, members = self.buffer(), 0, None
        rebuilt = self.index is None or widened
        if self.index is not None and not widened:
            fresh = to_lines(self._read([("summaries", number)]).drop("at") if kept else points.limit(0), self.spec)
            now = maintain.update(self.index, points, self.members, self.expired(before), fresh)
            self.index, members, read = now.index, now.members, now.rows_read
            stats = maintain.strip_stats(self.index).first().asDict() | {"built": self.built}
            if self.policy.should_rebuild(self.kind, stats):
                rebuilt = True
        if rebuilt:
            self.rebuilds += self.index is not None
            self.index = build(points, self.spec, self.cap, self.v_max, self.kind) if self.index is None else maintain.rebuild(self.index, points, self.v_max, self.spec)
            members = maintain.refresh_borders(self.index, to_lines(points, self.spec))
            self.built = maintain.strip_stats(self.index).first().vertices
        self._save(number, members)
        options, self.done = self.index.options, number
        self._load(options)
        updated = time.perf_counter()
        self.index.lookup(self.queries).withColumn("cycle", F.lit(number).cast("bigint")).write.mode("overwrite").parquet(f"{self.folder}/results/batch={number}")
        self._finish(number, rebuilt, began, updated, n - live, beyond, read)

    def _finish(self, number, rebuilt, began, updated, late, beyond, read) -> None:
        self.done = number
        self.log.append((number, rebuilt, updated - began, time.perf_counter() - updated, late, beyond, read))
        self._save_state()
        edge = None if self.newest is None else self.newest - self.window.n
        dead = [n for n, (low, top) in self.panes_of.items() if top <= edge] if edge is not None else []
        for n in dead:
            del self.panes_of[n]
        old = [f"{self.folder}/{what}/batch={n}" for n in dead for what in ("panes", "summaries")]
        old += [f"{self.folder}/arrived/batch={number}", f"{self.folder}/state/batch={number - 2}"]
        drop_folders(self.spark, old + [f"{self.folder}/{what}/index_version={number - 2}" for what in ("index", "members")])

    def results(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.folder}/results").select("cycle", "query_id", "rank", "tuple_id", "score")

    def report(self) -> DataFrame:
        """The log as a table."""
        return self.spark.createDataFrame(
            [(c, bool(r), u, q, la, be, rd) for c, r, u, q, la, be, rd in self.log], "cycle bigint, rebuilt boolean, update_seconds double, query_seconds double, late bigint, beyond_domain bigint, rows_read bigint"
        )


def cycles_to_end(points: DataFrame, arrival: str, window: int, step: int) -> int:
    """Cycles until the newest tuple is in a window: one that fills it, then one for every ``step`` numbers, the last of which may be fewer."""
    first, last = points.agg(F.min(arrival), F.max(arrival)).first()
    return 0 if first is None else 1 + max(0, -((first + window - 1 - last) // step))


def run_cycles(points: DataFrame, monitor: Monitor, first: int, step: int, cycles: int | None = None) -> DataFrame:
    """Update cycles over a finished stream: the window fills, then ``step`` tuples come and as many go before the queries of each cycle. Without ``cycles`` to the stream's end."""
    start = first + monitor.window.n
    for c in range(cycles_to_end(points, "tuple_id", monitor.window.n, step) if cycles is None else cycles):
        lo = first - 1 if c == 0 else start + (c - 1) * step - 1
        monitor.on_batch(points.where((F.col("tuple_id") > lo) & (F.col("tuple_id") <= start + c * step - 1)), c)
    return monitor.results()


def stream_cycles(stream: DataFrame, monitor: Monitor, checkpoint: str | None = None) -> DataFrame:
    """The same over a streaming DataFrame (tuple_id, x1, x2), one cycle a micro-batch, until what is there is used up."""
    writer = stream.writeStream.foreachBatch(monitor.on_batch).option("checkpointLocation", checkpoint or f"{monitor.folder}/checkpoint").trigger(availableNow=True)
    writer.start().awaitTermination()
    return monitor.results()


def best_per_pane(stream: DataFrame, time: str, value: str, tuple_id: str, late: str = "1 hour", pane: str = "1 day") -> DataFrame:
    """Tumbling panes of a stream: the best tuple of each, and how many came. Rows later than the watermark are dropped, ids that repeat within it too."""
    kept = stream.withColumn("event_time", F.col(time).cast("timestamp")).withWatermark("event_time", late).dropDuplicatesWithinWatermark([tuple_id])
    return kept.groupBy(F.window("event_time", pane).alias("w")).agg(F.max_by(tuple_id, value).alias("tuple_id"), F.max(value).alias("value"), F.count("*").alias("n")).select(F.col("w.start").alias("pane"), "tuple_id", "value", "n")


def best_per_session(df: DataFrame, time: str, user: str, value: str, tuple_id: str, gap: str = "6 hours") -> DataFrame:
    """Sessions of a user, closed by a gap, with their best tuple; works on streams (with a watermark) and tables."""
    own = df.withColumn("event_time", F.col(time).cast("timestamp"))
    return own.groupBy(user, F.session_window("event_time", gap).alias("s")).agg(F.max_by(tuple_id, F.struct(F.col(value), -F.col(tuple_id))).alias("tuple_id"), F.max(value).alias("value"), F.count("*").alias("n")).select(user, F.col("s.start").cast("timestamp_ntz").alias("session_start"), "tuple_id", "value", "n")
