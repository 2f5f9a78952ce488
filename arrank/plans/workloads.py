"""Experiment workloads on the given tables: sweeps that show which method wins and how measures move."""

from __future__ import annotations

import time
import uuid
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from arrank.operators import grid, skyband, topk
from arrank.operators.borders import recommended_vmax
from arrank.operators.highdim import pair_index, threshold_topk
from arrank.functions.dual import to_lines
from arrank.operators.index import as_plane, build
from arrank.operators import band
from arrank.operators.maintain import update
from arrank.plans.measures import index_bytes, index_profile
from arrank.plans.oracles import checks_sql
from arrank.sources.tables import fixture, queries, table
from arrank.sources.store import shared_folder
from arrank.streaming.replay import Setting, summary
from arrank.streaming.replay import replay as replay_stream
from arrank.streaming.windows import CountWindow, Monitor, TimeWindow, cycles_to_end, run_cycles

SHAPES = ("uniform", "correlated", "anticorrelated")


def vmax_sweep(spark: SparkSession, sf_dir: str, shapes=SHAPES, v_max=(100, 200, 500, 1000, 5000), k: int = 20) -> DataFrame:
    """Strips, survivors and vertices of strip and plane index by v_max and shape, with the skyband as yardstick."""
    rows = []
    for shape in shapes:
        points, spec = fixture(spark, sf_dir, shape)
        band = skyband.compute(points, k).count()
        for v in v_max:
            strip = build(points, spec, k, v)
            for kind, index in (("strip", strip), ("plane", as_plane(strip))):
                r = index_profile(index).first()
                rows.append((shape, v, kind, r.strips, r.survivors, r.strip_survivors, r.vertices, float(r.mean), float(r.cv), band))
    return spark.createDataFrame(rows, "shape string, v_max bigint, kind string, strips bigint, survivors bigint, strip_survivors bigint, vertices bigint, mean double, cv double, skyband bigint")


def storage(spark: SparkSession, sf_dir: str, k: int = 20) -> DataFrame:
    """Bytes of the index tables by shape and kind."""
    out = None
    for shape in SHAPES:
        points, spec = fixture(spark, sf_dir, shape)
        for kind in ("strip", "plane"):
            index = build(points, spec, k, recommended_vmax(points.count(), kind), kind)
            part = index_bytes(index).select(F.lit(shape).alias("shape"), F.lit(kind).alias("index_kind"), F.col("kind").alias("table"), "n", "bytes")
            out = part if out is None else out.unionByName(part)
    return out


def method_times(spark: SparkSession, sf_dir: str, shape: str = "uniform", sizes=(None,), m=(10, 100), k=(20,)) -> DataFrame:
    """Seconds to answer m queries by scan, grid, plane and strip index, on the first n tuples by id; all agree. Build time apart."""
    rows = []
    every, spec = fixture(spark, sf_dir, shape)
    for n in sizes:
        points = (every if n is None else every.orderBy("tuple_id").limit(n)).cache()
        count = points.count()
        for kk in k:
            built = {}
            for kind in ("strip", "plane"):
                t = time.perf_counter()
                built[kind] = build(points, spec, kk, recommended_vmax(count, kind), kind)
                rows.append((shape, count, kk, 0, f"build {kind}", time.perf_counter() - t, 0))
            for mm in m:
                asked = queries(spark, spec, mm, kk)
                for method, run in (("scan", lambda: topk.scan_many(points, asked)), ("grid", lambda: grid.topk(points, spec, asked)), ("plane", lambda: built["plane"].lookup(asked)), ("strip", lambda: built["strip"].lookup(asked))):
                    t = time.perf_counter()
                    got = run().agg(F.sum(F.hash("query_id", "rank", "tuple_id").cast("bigint"))).first()[0]
                    rows.append((shape, count, kk, mm, method, time.perf_counter() - t, got))
        points.unpersist()
    return spark.createDataFrame(rows, "shape string, n bigint, k bigint, m bigint, method string, seconds double, checksum bigint")


def grid_sweep(spark: SparkSession, sf_dir: str, name: str = "uniform", g=(4, 8, 16, 32, 64, 128, 256), m: int = 32) -> DataFrame:
    """Cells and rows visited in all by the grid's granularity."""
    points, spec = fixture(spark, sf_dir, name)
    asked, out = queries(spark, spec, m), None
    for n in g:
        part = grid.visits(points, spec, asked, n).agg(F.sum("cells_visited").alias("cells_visited"), F.sum("rows_visited").alias("rows_visited")).select(F.lit(n).alias("g"), "cells_visited", "rows_visited")
        out = part if out is None else out.unionByName(part)
    return out


def pairs_sweep(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    """Depth and accesses of the threshold merge in 3, 4, 6 and 8 dimensions."""
    out = None
    for name in ("orders_3d", "vectors3", "vectors4", "vectors6", "vectors8"):
        points, spec = fixture(spark, sf_dir, name)
        _, notes = threshold_topk(pair_index(points, spec, k=k), queries(spark, spec, 8, k))
        part = notes.agg(F.avg("depth").alias("depth"), F.avg("sorted_accesses").alias("sorted_accesses"), F.avg("random_accesses").alias("random_accesses"), F.count_if("exhausted").alias("exhausted")).select(F.lit(name).alias("data"), "*")
        out = part if out is None else out.unionByName(part)
    return out


def pairs_size(spark: SparkSession, sf_dir: str, k: int = 5, parts=(8, 4, 2, 1)) -> DataFrame:
    """Seconds of the threshold merge in three dimensions, its depth and accesses, by buffer size: one tuple of so many, up to all of them; beside the scan, with checksums that agree."""
    every, spec = fixture(spark, sf_dir, "orders_3d")
    asked, rows = queries(spark, spec, 8, k), []
    for p in parts:
        points = every.where(F.pmod("tuple_id", F.lit(p)) == 0).cache()
        n = points.count()
        t = time.perf_counter()
        index = pair_index(points, spec, k=k)
        built = time.perf_counter()
        sums = lambda df: df.agg(F.sum((F.col("query_id") + 1) * F.col("rank") * (F.col("tuple_id") % 9973))).first()[0]
        found, notes = threshold_topk(index, asked)
        got = sums(found)
        done = time.perf_counter()
        r = notes.agg(F.avg("depth"), F.avg("sorted_accesses"), F.avg("random_accesses"), F.count_if("exhausted")).first()
        u = time.perf_counter()
        want = sums(topk.scan_many(points, asked))
        rows.append((n, index.cap, built - t, done - built, time.perf_counter() - u, r[0], r[1], r[2], r[3], got, want))
        points.unpersist()
    return spark.createDataFrame(rows, "n bigint, cap bigint, build_seconds double, merge_seconds double, scan_seconds double, depth double, sorted_accesses double, random_accesses double, exhausted bigint, checksum bigint, scan_checksum bigint")


def survivor_changes(spark: SparkSession, sf_dir: str, n: int | None = None, step: int | None = None, kind: str = "strip") -> DataFrame:
    """cycle, strip_id, tuple_id, op: the survivors that come and go in each cycle of a count window, to the end of the stream. By default a window of half the stream, of which a fifth is replaced a cycle."""
    points, spec = fixture(spark, sf_dir, "events")
    first, last = points.agg(F.min("tuple_id"), F.max("tuple_id")).first()
    n = n or max(1, (last - first + 1) // 2)
    step = step or max(1, n // 5)
    schema, folder = "strip_id bigint, tuple_id bigint, op string, cycle bigint", f"{shared_folder(spark)}/changes-{uuid.uuid4().hex}"
    window, built, members, before = CountWindow(n), None, None, None
    cycles = cycles_to_end(points, "tuple_id", n, step)
    for c in range(cycles):
        newest = min(first + c * step + n - 1, last)
        buffer = window.alive(points, "tuple_id", newest)
        if built is None:
            built = build(buffer, spec, kind=kind)
        else:
            gone = points.where((F.col("tuple_id") > before - n) & (F.col("tuple_id") <= newest - n))
            fresh = to_lines(points.where((F.col("tuple_id") > before) & (F.col("tuple_id") <= newest)), spec)
            now = update(built, buffer, members, gone, fresh)
            built, members = now.index, now.members
            now.change.write.parquet(f"{folder}/cycle={c}")
        before = newest
    if cycles < 2:
        return spark.createDataFrame([], schema).select("cycle", "strip_id", "tuple_id", "op")
    return spark.read.schema(schema).parquet(folder).select("cycle", "strip_id", "tuple_id", "op")


# --- experiments over update cycles ---------------------------------------------------------

RIVALS = ("strip", "plane", "grid")
_GRIDS = (4, 8, 16, 32, 64, 128, 256)


@dataclass(frozen=True)
class Run:
    """A point of an experiment: a window of 1 / part of the stream, of which 1 / rate is replaced a cycle. sub: one of so many tuples, so that any window sees the whole stream."""

    label: str
    data: str
    part: int = 2
    rate: int = 10
    m: int = 32
    k: int = 20
    v_max: int = 1000
    g: int = 32
    methods: tuple[str, ...] = RIVALS
    sub: int = 1


#: By experiment, with the reference's parameters where the tables reach: window size, rate, number of queries, k,
#: vertices a strip, granularity of the grid, drift. All go to the end of their table.
EXPERIMENTS: dict[str, list[Run]] = {
    "size": [Run(f"{d} 1/{p}", d, p, m=100) for d in ("uniform", "anticorrelated") for p in (8, 4, 2)],
    "rate": [Run(f"1/{r}", "events", 5, r, m=100) for r in (100, 50, 20, 10, 5)],
    "queries": [Run(str(m), "uniform", m=m) for m in (10, 100, 1000)],
    "k": [Run(str(k), "uniform", k=k, m=100) for k in (1, 5, 10, 20, 50, 100)],
    "vmax": [Run(f"1/{p} {v}", "uniform", p, v_max=v, m=100, methods=("strip", "plane")) for p in (8, 2) for v in (100, 200, 500, 1000, 5000)],
    "grid": [Run(f"{d} {g}", d, g=g, m=100, methods=("grid",)) for d in ("uniform", "events") for g in _GRIDS] + [Run(f"{d} strip", d, m=100, methods=("strip",)) for d in ("uniform", "events")],
    "drift": [Run(f"1/{s}", "events_drift", 5, v_max=100, sub=s) for s in (1, 2, 5)],
}


def experiment(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A row a run and method: seconds of updates and queries over all cycles, what was kept and read, rebuilds, and a checksum in which all methods agree. Each method's group holds its whole window, as the rivals have no summary of it."""
    out = None
    for data, sub in dict.fromkeys((r.data, r.sub) for r in EXPERIMENTS[name]):
        points, spec = fixture(spark, sf_dir, data)
        if sub > 1:
            points = points.where(F.pmod("tuple_id", F.lit(sub)) == 0).withColumn("tuple_id", F.expr(f"tuple_id DIV {sub}"))
        first, last = points.agg(F.min("tuple_id"), F.max("tuple_id")).first()
        runs = [r for r in EXPERIMENTS[name] if (r.data, r.sub) == (data, sub)]
        size = lambda r: max(1, (last - first + 1) // r.part)
        settings = [Setting(r.label, method, size(r), max(1, size(r) // r.rate), r.m, r.k, r.v_max, r.g) for r in runs for method in r.methods]
        weights = [(q.w1, q.w2) for q in queries(spark, spec, max(r.m for r in runs)).orderBy("query_id").collect()]
        part = summary(replay_stream(points, spec, settings, weights, panes=False))
        out = part if out is None else out.unionByName(part)
    return out


def checks(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """label, method, n_answers and checksum of an experiment."""
    return experiment(spark, sf_dir, name).select("label", "method", "n_answers", "checksum")


def checks_oracle(name: str) -> str | None:
    """The checks in SQL; none where the stream is sub-sampled."""
    if any(r.sub > 1 for r in EXPERIMENTS[name]):
        return None
    return checks_sql([(r.label, r.data, f"greatest(1, (l - f + 1) // {r.part})", f"greatest(1, greatest(1, (l - f + 1) // {r.part}) // {r.rate})", r.m, r.k, r.methods) for r in EXPERIMENTS[name]])


def best_vmax(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of each window size and index the v_max with the least time of updates and queries, beside the recommended one."""
    own = experiment(spark, sf_dir, "vmax")
    best = own.groupBy("n", "method").agg(F.min_by("v_max", "seconds").alias("best"), F.min("seconds").alias("seconds"))
    pairs = [(r.n, r.method) for r in best.collect()]
    said = spark.createDataFrame([(n, x, recommended_vmax(n, x)) for n, x in pairs], "n bigint, method string, recommended bigint")
    return best.join(said, ["n", "method"])


def monitored(spark: SparkSession, sf_dir: str, data: str = "events", part: int = 2, rate: int = 5, m: int = 8, **options) -> Monitor:
    """A monitor that went over a whole stream in micro-batches, a window of 1 / part, of which 1 / rate is replaced a cycle."""
    points, spec = fixture(spark, sf_dir, data)
    asked = queries(spark, spec, m)
    first, last = points.agg(F.min("tuple_id"), F.max("tuple_id")).first()
    n = max(1, (last - first + 1) // part)
    if options.pop("early_domain", False):
        # The domain as it is known when the stream begins.
        early = points.where(F.col("tuple_id") < first + n).agg(F.min("x1"), F.max("x1"), F.min("x2"), F.max("x2")).first()
        spec = replace(spec, attributes=tuple(replace(a, lo=early[2 * i], hi=early[2 * i + 1]) for i, a in enumerate(spec.attributes)))
    monitor = Monitor(spark, spec, asked, CountWindow(n), **options)
    run_cycles(points, monitor, first, max(1, n // rate))
    return monitor


def late_rows(spark: SparkSession, sf_dir: str, periods: int = 2, m: int = 8) -> Monitor:
    """Batches of five days over a window of so many of these periods, in which every 7th event comes one period late and every 11th three."""
    points, spec = fixture(spark, sf_dir, "events")
    at = table(spark, sf_dir, "events").select(F.col("event_id").alias("tuple_id"), F.expr("unix_date(cast(ts as date)) DIV 5").cast("bigint").alias("at"))
    rows = points.join(at, "tuple_id").withColumn("came", F.col("at") + F.when(F.col("tuple_id") % 11 == 0, 3).when(F.col("tuple_id") % 7 == 0, 1).otherwise(0))
    monitor = Monitor(spark, spec, queries(spark, spec, m), TimeWindow(periods))
    for number, came in enumerate(sorted(r[0] for r in rows.select("came").distinct().collect())):
        monitor.on_batch(rows.where(F.col("came") == came).drop("came"), number)
    return monitor


def scenarios(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """By one attribute, by the other, then by a mix: sensor readings and shipments, one index each."""
    out = None
    for name in ("events", "lineitem"):
        points, spec = fixture(spark, sf_dir, name)
        asked = [(i, *spec.raw_weights(w), k) for i, w in enumerate(((1, 0), (0, 1), (2, 3)))]
        part = build(points, spec, k).lookup(spark.createDataFrame(asked, "query_id bigint, w1 bigint, w2 bigint, k int")).select(F.lit(name).alias("data"), "*")
        out = part if out is None else out.unionByName(part)
    return out


def band_widths(spark: SparkSession, sf_dir: str, name: str = "part", k: int = 10) -> DataFrame:
    """Tuples in the union and the intersection by the band's width, as a multiple of the middle ratio."""
    points, spec = fixture(spark, sf_dir, name)
    x = spec.attributes[0].range / spec.attributes[1].range
    rows = [(10 * i + j, x / w, x * w, k, mode) for i, w in enumerate((1.0, 1.1, 1.5, 2.0, 4.0)) for j, mode in enumerate(("union", "intersection"))]
    bands = spark.createDataFrame(rows, "band_id bigint, x1 double, x2 double, k int, mode string")
    got = band.query(build(points, spec), bands).groupBy("band_id").agg(F.count("*").alias("tuples"))
    return bands.join(got, "band_id", "left").select("x1", "x2", "mode", F.coalesce("tuples", F.lit(0)).alias("tuples"))
