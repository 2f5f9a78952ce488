"""The engine on Spark: edge cases, exactness against the scan, upkeep, streaming, plans."""

import random

import pytest
from pyspark.sql import functions as F

from arrank.functions import dual
from arrank.functions.spec import Attribute, DomainViolation, RankSpec, ScoreOverflow
from arrank.functions.sqlfns import register, register_lookup
from arrank.operators import band, borders, grid, index, maintain, pruning, skyband, topk
from arrank.operators.highdim import pair_index, plan_pairs, threshold_topk
from arrank.plans import measures, workloads
from arrank.sources import store
from arrank.sources.tables import fixture, lineitem_keyed, plain, queries, read_queries, reduced, table
from arrank.streaming.replay import METHODS, Setting, replay, windows_of
from arrank.streaming.windows import CountWindow, Monitor, best_per_pane, cycles_to_end, run_cycles, stream_cycles

SCHEMA = "tuple_id bigint, x1 bigint, x2 bigint"


def make(spark, rows):
    points = spark.createDataFrame(rows, SCHEMA)
    return points, plain().resolve(points)


def rows_of(df):
    return sorted(tuple(r) for r in df.select("query_id", "rank", "tuple_id", "score").collect())


def same(points, spec, asked, built):
    assert rows_of(built.lookup(asked)) == rows_of(topk.scan_many(points, asked))


CASES = {
    "empty": [],
    "one": [(5, 3, 4)],
    "fewer than k": [(i, i, 7 - i) for i in range(4)],
    "all equal": [(i, 3, 3) for i in range(50)],
    "equal x1": [(i, 9, i % 11) for i in range(60)],
    "equal x2": [(i, i % 11, 9) for i in range(60)],
    "best corner": [(0, 100, 100)] + [(i, i % 13, i % 7) for i in range(1, 70)],
    "through one point": [(i, i, 20 - i) for i in range(21)],
    "ties": [(i, i % 5, i // 5 % 5) for i in range(200)],
}


@pytest.mark.parametrize("name", CASES)
@pytest.mark.parametrize("kind", ["strip", "plane"])
def test_index_equals_scan_on_degenerate_data(spark, name, kind):
    points, spec = make(spark, CASES[name])
    built = index.build(points, spec, cap=6, v_max=10, kind=kind, inner=2)
    rows = [(q, 1 + q * 5 % 7, 1 + q * 3 % 5, 1 + q % 6) for q in range(12)] + [(90, 1, 0, 5), (91, 0, 1, 5), (92, 1, 1_000_000_000, 6), (93, 1_000_000_000, 1, 6), (94, 1, 1, 0)]
    same(points, spec, spark.createDataFrame(rows, "query_id bigint, w1 bigint, w2 bigint, k int"), built)


def test_index_equals_scan_at_and_around_crossings(spark):
    rng = random.Random(3)
    points, spec = make(spark, [(i, rng.randint(0, 40), rng.randint(0, 40)) for i in range(120)])
    built = index.build(points, spec, cap=8, v_max=20)
    p = {r.tuple_id: (r.x1, r.x2) for r in points.collect()}
    asked = []
    for q in range(120):
        (a, b), (c, d) = p[rng.randrange(120)], p[rng.randrange(120)]
        if (a - c) * (b - d) < 0:
            w1, w2 = abs(b - d), abs(a - c)
            asked += [(3 * q, w1, w2, 8), (3 * q + 1, w1 * 10**6, w2 * 10**6 + 1, 8), (3 * q + 2, w1 * 10**6, w2 * 10**6 - 1, 8)]
    borders_at = [(10_000 + i, den, num, 8) for i, (num, den) in enumerate(maintain.borders_of(built))]
    same(points, spec, spark.createDataFrame(asked + borders_at, "query_id bigint, w1 bigint, w2 bigint, k int"), built)


def test_refused_and_rejected_input(spark):
    points, spec = make(spark, CASES["ties"])
    built = index.build(points, spec, cap=3)
    with pytest.raises(index.KExceedsCap):
        built.lookup(queries(spark, spec, 2, 4))
    with pytest.raises(index.PlaneTooLarge):
        index.build(points, spec, cap=3, kind="plane", plane_limit=2)
    raw = spark.createDataFrame([(1, 1.5, 2.0), (2, None, 1.0), (3, float("nan"), 1.0), (None, 1.0, 1.0)], "id bigint, a double, b double")
    s = RankSpec("id", (Attribute("a", 10), Attribute("b", 10, "low")))
    assert s.points(raw).collect()[0][:] == (1, 15, -20) and s.points(raw).count() == 1 and s.rejected(raw).first()[0] == 3
    with pytest.raises(DomainViolation):
        RankSpec("id", (Attribute("a", 10, lo=0, hi=10), Attribute("b"))).resolve(raw)
    assert RankSpec("id", (Attribute("a", 10, lo=0, hi=10), Attribute("b", lo=0, hi=5))).violations(raw).count() == 1
    with pytest.raises(ScoreOverflow):
        spec.check((1 << 60, 1 << 60))


def test_pruning_and_borders(spark, small):
    points, spec = fixture(spark, small, "uniform")
    lines = dual.to_lines(points, spec)
    xs = borders.equi_angle(spec, 5)
    b = spark.createDataFrame([(i, *x) for i, x in enumerate(xs)], "border_id bigint, num bigint, den bigint")
    assert sorted(map(tuple, borders.kth(lines, xs, 7).collect())) == sorted(map(tuple, borders.kth_by_window(lines, b, 7).collect()))
    found = pruning.seeds(lines, xs, 7)
    kept = pruning.by_strip(lines, found)
    capped = pruning.by_strip(lines, pruning.seeds(lines, xs, 7, True, float(spec.attributes[1].range)))
    assert capped.count() <= kept.count() < points.count()
    s = found[2]
    hi1, hi2 = (a.hi for a in spec.attributes)
    assert pruning.halfspace(points, hi1, hi2, s.x, s.y).count() == grid.halfspace(points, spec, s.x, s.y, 8).count()


def test_adding_a_border_never_prunes_less(spark, small):
    points, spec = fixture(spark, small, "anticorrelated")
    built = index.build(points, spec, cap=10, v_max=10**9, inner=1)
    more = index.add_border(built, (1, 3))
    assert more.strips.count() == built.strips.count() + 1
    assert more.survivors.select("tuple_id").distinct().exceptAll(built.survivors.select("tuple_id").distinct()).count() == 0
    same(points, spec, queries(spark, spec, 16, 10), more)


def test_measures(spark, small):
    points, spec = fixture(spark, small, "anticorrelated")
    strip, plane = (index.build(points, spec, 20, 200, kind) for kind in ("strip", "plane"))
    s, p = measures.index_profile(strip).first(), measures.index_profile(plane).first()
    assert s.vertices <= p.vertices and s.survivors == p.survivors and s.most <= 200
    assert measures.mismatches(strip.lookup(queries(spark, spec)), plane.lookup(queries(spark, spec))).first()[0] == 0
    assert all(r.merged >= r.parts for r in measures.merge_gap(points, spec, 20).collect())
    assert measures.pruning_ratio(strip).first().pruned > 0.5 and measures.excess(strip).first()[0] >= 0
    assert skyband.compute(points, 3).count() == skyband.dominated_counts(points, 3).count()
    c = measures.complexity(strip).first()
    assert c.vertices - c.edges + c.faces == 1


def test_bands(spark, small):
    points, spec = fixture(spark, small, "supplier")
    built = index.build(points, spec, cap=5)
    x = spec.attributes[0].range / spec.attributes[1].range
    bands = spark.createDataFrame([(0, x * 0.4, x * 2, 3, "union"), (1, x * 0.4, x * 2, 3, "intersection"), (2, x, x, 3, "union"), (3, x, x, 3, "intersection")], "band_id bigint, x1 double, x2 double, k int, mode string")
    got = {}
    for r in band.query(built, bands).collect():
        got.setdefault(r.band_id, set()).add(r.tuple_id)
    one = {r.tuple_id for r in topk.scan(points, spec.raw_weights((1, 1)), 3).collect()}
    assert got[2] == got[3] == one and got[1] <= one <= got[0]
    assert band.from_weight_ranges((1, 2), (3, 4)) == (1.5, 4.0) and band.level(built, 2).count() > 0


def test_more_dimensions_end_exhausted_or_proven(spark, small):
    points, spec = fixture(spark, small, "vectors6")
    asked = queries(spark, spec, 4, 5)
    answers, notes = threshold_topk(pair_index(points, spec, cap=60), asked, depth=15)
    assert rows_of(answers) == rows_of(topk.scan_many(points, asked))
    assert {r.query_id for r in notes.collect()} == {0, 1, 2, 3} and plan_pairs(5) == [(0, 1), (2, 3), (4,)]
    few = points.limit(3)
    answers, _ = threshold_topk(pair_index(few, spec, cap=60), asked)
    assert rows_of(answers) == rows_of(topk.scan_many(few, asked))


def test_cycles_follow_the_buffer_and_replay_changes_nothing(spark, small):
    points, spec = fixture(spark, small, "events")
    asked, first = queries(spark, spec, 6, 10), points.agg(F.min("tuple_id")).first()[0]
    monitor = Monitor(spark, spec, asked, CountWindow(300), cap=10, v_max=50, policy=maintain.Policy(50))
    got = run_cycles(points, monitor, first, 60, 3)
    before = sorted(map(tuple, got.collect()))
    monitor.on_batch(points.limit(10), 2)  # replayed
    assert sorted(map(tuple, monitor.results().collect())) == before
    for c in range(3):
        buffer = points.where((F.col("tuple_id") >= first + 60 * c) & (F.col("tuple_id") < first + 60 * c + 300))
        assert sorted(r[1:] for r in before if r[0] == c) == rows_of(topk.scan_many(buffer, asked))


def window_rows(points, lo, hi, asked):
    return rows_of(topk.scan_many(points.where((F.col("tuple_id") > lo) & (F.col("tuple_id") <= hi)), asked))


def test_replay_methods_agree_with_the_scan_of_each_window(spark, small):
    points, spec = fixture(spark, small, "events_drift")
    asked = queries(spark, spec, 3, 5)
    weights = [(q.w1, q.w2) for q in asked.orderBy("query_id").collect()]
    settings = [Setting(x, x, 300, 130, 3, 5, v_max=20) for x in METHODS]
    for panes in (True, False):
        got = replay(points, spec, settings, weights, answers=True, panes=panes).collect()
        for c, hi in enumerate((299, 429, 559, 689, 819, 949, 999)):
            want = window_rows(points, hi - 300, hi, asked)
            for x in METHODS:
                assert sorted((r.query_id, r["rank"], r.tuple_id, r.score) for r in got if r.cycle == c and r.method == x) == want
        assert {r.cycle for r in got} == set(range(7))
    for n, want in ((1000, 1), (999, 2), (800, 2), (799, 3), (5000, 1)):
        assert cycles_to_end(points, "tuple_id", n, 200) == want == len(windows_of(0, 999, n, 200))
    assert cycles_to_end(points.limit(0), "tuple_id", 10, 5) == 0 and replay(points.limit(0), spec, settings, weights).count() == 0


def test_experiments_agree_and_show_the_reference_s_trends(spark, small):
    got = workloads.experiment(spark, small, "k").collect()
    by = {}
    for r in got:
        by.setdefault(r.label, []).append(r)
    assert all(len({r.checksum for r in rows}) == 1 and len(rows) == 3 for rows in by.values())
    vertices = {(r.label, r.method): r.vertices for r in got}
    assert all(vertices[k, "strip"] <= vertices[k, "plane"] for k, _ in vertices)
    assert vertices["1", "strip"] < vertices["20", "strip"]


def stream_monitor(spark, spec, asked, kind, **options):
    return Monitor(spark, spec, asked, CountWindow(300), cap=5, v_max=60, kind=kind, **options)


@pytest.mark.parametrize("kind", ["strip", "plane"])
def test_late_rows_are_counted_and_dropped(spark, kind):
    rng = random.Random(3)
    rows = [(i, rng.randrange(1000), rng.randrange(1000)) for i in range(420)]
    late = [(5, 1000, 1000), (7, 990, 999), (9, 1000, 980), (11, 995, 995), (13, 999, 1000)]
    frame = lambda r: spark.createDataFrame(r, "tuple_id bigint, x1 bigint, x2 bigint")
    rows = [r for r in rows if r[0] not in {x[0] for x in late}]
    spec = RankSpec("tuple_id", (Attribute("x1", lo=0, hi=1000), Attribute("x2", lo=0, hi=1000)))
    asked = queries(spark, spec, 4, 5)
    monitor = stream_monitor(spark, spec, asked, kind)
    monitor.on_batch(frame([r for r in rows if r[0] < 350]), 0)
    monitor.on_batch(frame(late + [r for r in rows if 350 <= r[0] < 380]), 1)
    monitor.on_batch(frame(late), 2)
    monitor.on_batch(frame([(60, 1, 1)]), 3)  # outside too
    monitor.on_batch(frame([r for r in rows if r[0] >= 380]), 4)
    every = frame(rows)
    got = monitor.results().collect()
    for c, hi in enumerate((349, 379, 379, 379, 419)):
        assert sorted(tuple(r)[1:] for r in got if r.cycle == c) == window_rows(every, hi - 300, hi, asked)
    assert [r.late for r in monitor.report().orderBy("cycle").collect()][1:4] == [5, 5, 1]


@pytest.mark.parametrize("kind", ["strip", "plane"])
def test_rows_beyond_the_domain(spark, kind):
    rng = random.Random(8)
    frame = lambda r: spark.createDataFrame(r, "tuple_id bigint, x1 bigint, x2 bigint")
    rows = [(i, rng.randrange(100), rng.randrange(100)) for i in range(300)]
    more = [(300 + i, 101 + i, 100 + 2 * i) for i in range(40)]
    spec = RankSpec("tuple_id", (Attribute("x1", lo=0, hi=100), Attribute("x2", lo=0, hi=100)))
    asked = queries(spark, spec, 4, 5)
    wide, drop = stream_monitor(spark, spec, asked, kind), stream_monitor(spark, spec, asked, kind, beyond="drop")
    for m in (wide, drop):
        m.on_batch(frame(rows), 0)
        m.on_batch(frame(more), 1)
    assert sorted(tuple(r)[1:] for r in wide.results().where("cycle = 1").collect()) == window_rows(frame(rows + more), 39, 339, asked)
    assert sorted(tuple(r)[1:] for r in drop.results().where("cycle = 1").collect()) == window_rows(frame(rows), 39, 339, asked)
    assert wide.rebuilds == 1 and drop.log[-1][5] == 40 and wide.spec.attributes[0].hi == 140
    with pytest.raises(DomainViolation):
        stream_monitor(spark, spec, asked, kind, beyond="raise").on_batch(frame(more), 0)
    with pytest.raises(DomainViolation):
        maintain.update(index.build(frame(rows), spec, 5, kind=kind), frame(rows + more))


def test_a_monitor_goes_on_from_its_folder(spark, small):
    points, spec = fixture(spark, small, "events")
    asked = queries(spark, spec, 3, 5)
    one = stream_monitor(spark, spec, asked, "plane")
    part = lambda a, b: points.where((F.col("tuple_id") >= a) & (F.col("tuple_id") < b))
    one.on_batch(part(0, 300), 0)
    one.on_batch(part(300, 360), 1)
    two = stream_monitor(spark, spec, asked, "plane", folder=one.folder)
    assert two.done == 1 and two.newest == 359
    two.on_batch(part(300, 360), 1)  # replayed
    two.on_batch(part(360, 700), 2)
    got = two.results().collect()
    for c, hi in enumerate((299, 359, 699)):
        assert sorted(tuple(r)[1:] for r in got if r.cycle == c) == window_rows(points, hi - 300, hi, asked)
    assert two.index.strips.count() == 1 and two.index.survivors.count() < 150  # still pruned


def test_upkeep_reads_less_when_points_move_inward(spark, small):
    points, spec = fixture(spark, small, "uniform")
    points = points.cache()
    built = index.build(points, spec)
    lines = dual.to_lines(points, spec)
    none = lines.limit(0)
    first = maintain.update(built, points, None, none, none)
    best = spark.createDataFrame([(10**9 + i, spec.attributes[0].hi - i, spec.attributes[1].hi - i) for i in range(30)], points.schema)
    now = points.unionByName(best)
    got = maintain.update(first.index, now, first.members, none, dual.to_lines(best, spec))
    assert got.reread == 0 and got.rows_read <= first.index.survivors.select("tuple_id").distinct().count() + 30
    same(now, spec, queries(spark, spec, 12), got.index)
    assert set(r[0] for r in got.change.where("op = '-'").select("tuple_id").collect())


def test_groups_of_a_build_are_bounded(spark):
    points, spec = fixture(spark, "/root/testdata/sf0.1", "anticorrelated")
    points = points.cache()
    lines = dual.to_lines(points, spec)
    found, counts, best = pruning.placed(lines, borders.equi_angle(spec, 7), 20, index.CROWD, borders.fraction_bits(spec))
    assert max(counts.values()) <= index.CROWD and len(found) > 8 and len(best) == 40
    per = pruning.survivors(lines, found, 20).groupBy("strip_id").count().agg(F.max("count")).first()[0]
    assert per <= index.CROWD
    points.unpersist()


def test_refused_and_wide_bands(spark, small):
    points, spec = fixture(spark, small, "supplier")
    built = index.build(points, spec, cap=5)
    schema = "band_id bigint, x1 double, x2 double, k int, mode string"
    wide = band.query(built, spark.createDataFrame([(0, 0.0, float("inf"), 5, "union"), (1, 1e12, 1e15, 5, "intersection")], schema)).collect()
    assert len([r for r in wide if r.band_id == 1]) == 5
    able = {r.tuple_id for r in topk.scan_many(points, queries(spark, spec, 64, 5, "angle")).collect()}
    assert able <= {r.tuple_id for r in wide if r.band_id == 0}
    with pytest.raises(index.KExceedsCap):
        band.query(built, spark.createDataFrame([(0, 1.0, 2.0, 6, "union")], schema))
    with pytest.raises(ValueError):
        band.query(built, spark.createDataFrame([(0, 3.0, 2.0, 2, "union")], schema))
    register_lookup(built, "refusing")
    for call in ("1L, 1L, 6", "0L, 0L, 2", "-1L, 2L, 2"):
        with pytest.raises(Exception, match="index keeps|negative"):
            spark.sql(f"SELECT * FROM refusing({call})").collect()


def test_predicted_cost():
    import math

    for d, power in ((3, 2.0), (4, 2.5)):
        got = measures.predicted_cost(10**6, 20, d)
        s = 20 * math.log(10**6) ** (d - 1) / math.factorial(d - 1)
        assert got["survivors"] == pytest.approx(s) and got["space"] == pytest.approx(s**d) and got["query"] == pytest.approx(s**power)


@pytest.mark.parametrize("policy", ["recompute", "skyband"])
def test_grid_monitor_runs_to_the_end_of_the_stream(spark, small, policy):
    points, spec = fixture(spark, small, "events")
    asked = queries(spark, spec, 2, 5)
    got = grid.monitor(points, asked, "tuple_id", 300, 290, None, policy).collect()
    assert {r.cycle for r in got} == {0, 1, 2, 3}
    for c, end in enumerate((300, 590, 880, 1000)):
        own = sorted((r.query_id, r["rank"], r.tuple_id, r.score) for r in got if r.cycle == c)
        assert own == rows_of(topk.scan_many(points.where((F.col("tuple_id") >= end - 300) & (F.col("tuple_id") < end)), asked))


def test_survivor_changes_run_to_the_end_of_the_stream(spark, small):
    got = workloads.survivor_changes(spark, small, 600, 390).collect()
    assert {r.cycle for r in got} <= {1, 2} and any(r.cycle == 2 for r in got)


def test_streaming_source_and_panes(spark, small, tmp_path):
    points, spec = fixture(spark, small, "events")
    for n in range(3):
        points.where(F.col("tuple_id").between(n * 100, n * 100 + 99)).coalesce(1).write.parquet(f"{tmp_path}/in/{n}")
    stream = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    monitor = Monitor(spark, spec, queries(spark, spec, 4, 5), CountWindow(150), cap=5)
    got = stream_cycles(stream, monitor)
    assert got.select("cycle").distinct().count() == 3
    last = points.where(F.col("tuple_id").between(monitor.newest - 149, monitor.newest) & (F.col("tuple_id") < 300))
    assert sorted(tuple(r)[1:] for r in got.where("cycle = 2").collect()) == rows_of(topk.scan_many(last, queries(spark, spec, 4, 5)))
    table(spark, small, "events").write.parquet(f"{tmp_path}/events")
    events = spark.readStream.schema(table(spark, small, "events").schema).parquet(f"{tmp_path}/events")
    q = best_per_pane(events, "ts", "value", "event_id").writeStream.outputMode("append").format("memory").queryName("panes").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("panes").count() > 0


def test_policies():
    p = maintain.Policy(100)
    assert p.should_rebuild("strip", {"mean": 151, "cv": 0}) and p.should_rebuild("strip", {"mean": 1, "cv": 2.6}) and not p.should_rebuild("strip", {"mean": 150, "cv": 2.5})
    assert p.should_rebuild("plane", {"vertices": 301, "built": 100}) and not p.should_rebuild("plane", {"vertices": 300, "built": 100})


def test_stored_versions_and_functions(spark, small, tmp_path):
    points, spec = fixture(spark, small, "part")
    built = index.build(points, spec)
    for v in (0, 1, 1):
        store.save_index(built.parts, str(tmp_path / "ix"), v)
    again = index.Index(spec, built.cap, "strip", store.load_index(spark, str(tmp_path / "ix")), points)
    same(points, spec, queries(spark, spec, 5), again)
    register(spark)
    assert spark.sql("SELECT linear_score(2, 3, 10, 100), dual_x(0, 1), dual_x(2, 1)").first()[:] == (320, float("inf"), 0.5)
    register_lookup(built, "look")
    w = spec.raw_weights((2, 5))
    assert [tuple(r) for r in spark.sql(f"SELECT * FROM look({w[0]}, {w[1]}, 4) ORDER BY rank").collect()] == [tuple(r) for r in topk.scan(points, w, 4).orderBy("rank").collect()]
    versions = spark.createDataFrame([(0, 0), (1, 5)], "version bigint, cycle bigint")
    assert sorted(map(tuple, store.version_at(versions, spark.range(3, 8).withColumnRenamed("id", "cycle")).collect())) == [(3, 0), (4, 0), (5, 1), (6, 1), (7, 1)]
    asked = spark.createDataFrame([(0, 6, 4, 3), (1, 3, 2, 9), (2, 1, 1, 1)], "query_id bigint, w1 bigint, w2 bigint, k int")
    assert sorted((r.w1, r.w2, r.k, r.query_ids) for r in reduced(asked).collect()) == [(1, 1, 1, [2]), (3, 2, 9, [0, 1])]
    for fmt, write in (("csv", lambda p: asked.write.csv(p, header=True)), ("json", lambda p: asked.write.json(p))):
        write(str(tmp_path / fmt))
        assert read_queries(spark, str(tmp_path / fmt), fmt).count() == 3


def test_lineitem_ids_are_unique(spark, small):
    rows = lineitem_keyed(spark, small)
    assert rows.select("line_id").distinct().count() == rows.count()


def test_plans(spark, small, capsys):
    source = table(spark, small, "orders")
    points, spec = fixture(spark, small, "orders_date")
    text = lambda df: df._jdf.queryExecution().toString()
    scan = text(topk.scan(points, (3, 2), 5))
    assert "TakeOrderedAndProject" in scan and "o_comment" not in scan.split("Physical Plan")[1] and source.columns
    lookup = text(index.build(points, spec).lookup(queries(spark, spec))).split("== Physical Plan ==")[1]
    assert lookup.count("Exchange hashpartitioning") <= 2 and "BroadcastNestedLoopJoin" not in lookup and "SortMergeJoin" not in lookup
    assert "Exchange" in text(skyband.compute(points, 3)) and "Coalesce" not in text(skyband.compute(points, 3))
    kept = text(pruning.by_strip(dual.to_lines(points, spec), pruning.seeds(dual.to_lines(points, spec), borders.equi_angle(spec, 3), 5)))
    assert "BroadcastNestedLoopJoin" in kept and "CartesianProduct" not in kept and "Exchange hashpartitioning" not in kept
    assert "CartesianProduct" not in text(index.build(points, spec).lookup(queries(spark, spec)))


def test_entry_runs_and_names_match():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 640


def test_scan_of_many_queries_keeps_no_pairs(spark, small):
    rng = random.Random(11)
    rows = [(i, rng.randint(-9, 9), rng.randint(0, 9)) for i in range(300)]
    points = spark.createDataFrame(rows, SCHEMA).repartition(5)
    weights = [(q, 1 + q % 4, q % 3, (7, 1, 0, 400)[q % 4]) for q in range(12)] + [(90, -3, 2, 5), (91, 1 << 62, 0, 3)]
    asked = spark.createDataFrame(weights, "query_id bigint, w1 bigint, w2 bigint, k int")
    want = lambda some, rows: sorted((q, n + 1, t, w1 * x1 + w2 * x2) for q, w1, w2, k in some for n, (t, x1, x2) in enumerate(sorted(rows, key=lambda r: (-w1 * r[1] - w2 * r[2], r[0]))[:k]))
    assert rows_of(topk.scan_many(points, asked.where("query_id < 91"))) == want(weights[:-1], rows)
    flat = [(t, 1 if t % 7 else 0, 5) for t, _, _ in rows]
    assert rows_of(topk.scan_many(spark.createDataFrame(flat, SCHEMA), asked.where("query_id = 91"))) == want(weights[-1:], flat)
    with pytest.raises(Exception, match="OverflowError"):
        topk.scan_many(points, asked.where("query_id = 91")).collect()
    plan = topk.scan_many(points, asked)._jdf.queryExecution().toString().split("== Physical Plan ==")[1]
    # The pairs of tuples and queries were sorted in each task before they were cut off.
    assert "Join" not in plan and "MapInArrow" in plan


def test_only_repeated_keys_of_lineitem_are_numbered_by_a_window(spark, small):
    from pyspark.sql import Window

    from arrank.sources.tables import PACKED

    own = table(spark, small, "lineitem").withColumn("packed", F.expr(PACKED))
    every = own.withColumn("line_id", F.col("packed") * 4 + F.row_number().over(Window.partitionBy("packed").orderBy("l_extendedprice", "l_shipdate", "l_quantity")) - 1)
    ids = lambda df: sorted(tuple(r) for r in df.select("line_id", "l_extendedprice", "l_tax").collect())
    keyed = lineitem_keyed(spark, small)
    assert ids(keyed) == ids(every) and any(i % 4 for i, *_ in ids(keyed))
    plan = keyed._jdf.queryExecution().toString().split("== Physical Plan ==")[1]
    assert "LeftAnti" in plan and plan.count("Exchange hashpartitioning") == 1 and "LeftSemi" in plan


def test_deep_lists_are_kept_without_runs(spark, small):
    rng = random.Random(5)
    points, spec = make(spark, [(i, rng.randint(0, 900), rng.randint(0, 60)) for i in range(3000)])
    built = index.build(points, spec, cap=150, crowd=300, runs=False)
    rows = [(q, 1 + q * 5 % 7, 1 + q * 3 % 50, (150, 1, 40)[q % 3]) for q in range(9)] + [(90, 1, 0, 150), (91, 0, 1, 150), (92, 1, 10**9, 9), (93, 10**9, 1, 9)]
    same(points, spec, spark.createDataFrame(rows, "query_id bigint, w1 bigint, w2 bigint, k int"), built)
    assert {r.kind for r in built.parts.select("kind").distinct().collect()} == {"strip", "line", "limit"}
    assert all(150 <= r.n_lines <= 300 for r in built.strip_rows()) and len(built.strip_rows()) > 1
    with pytest.raises(ValueError, match="no runs"):
        built.runs  # noqa: B018
    # A cap above the crowd made strips that can never have few enough survivors, split 24 times over.
    three, spec3 = fixture(spark, small, "orders_3d")
    deep = pair_index(three, spec3, cap=index.CROWD + 200)
    assert deep.indexes[0].options["crowd"] >= 2 * deep.cap and not deep.indexes[0].options["runs"]
    assert len(deep.indexes[0].strip_rows()) <= 8
    asked = queries(spark, spec3, 4, 5)
    assert rows_of(threshold_topk(deep, asked)[0]) == rows_of(topk.scan_many(three, asked))


def test_pairs_are_built_and_read_in_the_passes_of_one(spark, small):
    jobs, windows = {}, {}
    for name, d in (("vectors4", 4), ("vectors8", 8)):
        points, spec = fixture(spark, small, name)
        spark.sparkContext.setJobGroup(name, name)
        deep = pair_index(points, spec, cap=20)
        jobs[name] = len(spark.sparkContext.statusTracker().getJobIdsForGroup(name))
        spark.sparkContext.setJobGroup("other", "other")
        rows = [(0, *range(1, d + 1), 5), (1, *(1 if i % 2 else 0 for i in range(d)), 5), (2, *(0 if i % 2 else 1 for i in range(d)), 5)]
        asked = spark.createDataFrame(rows, "query_id bigint, " + "".join(f"w{i + 1} bigint, " for i in range(d)) + "k int")
        lists = deep.lists(asked, 12)
        windows[name] = lists._jdf.queryExecution().optimizedPlan().toString().count("Window")
        held = [tuple(r) for r in points.collect()]
        want = {(w[0], p, n + 1, t, -v) for w in rows for p in range(d // 2) for n, (v, t) in enumerate(sorted((-w[1 + 2 * p] * r[1 + 2 * p] - w[2 + 2 * p] * r[2 + 2 * p], r[0]) for r in held)[:12])}
        assert {tuple(r) for r in lists.collect()} == want
    # Each pair had passes, plans and exchanges of its own, that the driver's memory grew with.
    assert jobs["vectors4"] == jobs["vectors8"] > 0 and windows["vectors4"] == windows["vectors8"]


def test_planes_are_split_together_as_each_alone(spark):
    rng = random.Random(8)
    lines = spark.createDataFrame([(i, *(rng.randint(0, m) for m in (900, 900, 60, 7))) for i in range(2000)], "tuple_id bigint, a0 bigint, b0 bigint, a1 bigint, b1 bigint").repartition(3)
    specs = [RankSpec("tuple_id", (Attribute("x1", lo=0, hi=one), Attribute("x2", lo=0, hi=two))) for one, two in ((900, 900), (7, 60))]
    frames, bits = [borders.equi_angle(s, 1) for s in specs], [borders.fraction_bits(s) for s in specs]
    got = pruning.placed_all(lines, frames, 20, 60, bits)
    alone = [pruning.placed(lines.selectExpr("tuple_id", f"a{p} a", f"b{p} b"), frames[p], 20, 60, bits[p]) for p in (0, 1)]
    assert len(got[0][0]) > 2 and len(got[0][0]) != len(got[1][0])
    assert [(s, n, sorted(map(tuple, best))) for s, n, best in got] == [(s, n, sorted(map(tuple, best))) for s, n, best in alone]


def test_faces_met_are_counted_without_the_plane(spark, small):
    from fractions import Fraction as Fr

    from arrank.operators import arrangement
    from arrank.plans.registry import QUERIES

    rng = random.Random(8)
    lines = [(i, rng.randint(0, 6), rng.randint(0, 6)) for i in range(80)]
    probes = [(1, 3, 3), (2, 0, 9), (3, 7, 50)]
    lo, hi = (1, 12), (12, 1)
    got = arrangement.faces_met(spark.createDataFrame(lines, "tuple_id bigint, a bigint, b bigint"), spark.createDataFrame(probes, "line_id bigint, a bigint, b bigint"), lo, hi)
    points = {q: {Fr(b - pb, pa - a) for _, a, b in lines if a != pa and Fr(*lo) < Fr(b - pb, pa - a) < Fr(*hi)} for q, pa, pb in probes}
    assert dict(got.collect()) == {q: len(x) + 1 for q, x in points.items() if x} and points[1]
    assert "InPandas" not in QUERIES["zone_faces_supplier"](spark, small)._jdf.queryExecution().toString()


def test_arrangement_sizes_are_counted_without_the_plane(spark, small):
    from arrank.operators import arrangement
    from arrank.plans.registry import QUERIES

    rng = random.Random(9)
    schema = "tuple_id bigint, a bigint, b bigint"
    lines = spark.createDataFrame([(i, rng.randint(0, 1000), rng.randint(0, 1000)) for i in range(25)], schema)
    assert arrangement.sizes(lines).collect() == arrangement.counts(arrangement.build(lines, (1, 2000), (2000, 1))).drop("strip_id").collect()
    # Many lines through one point, which the plane refuses where their ids are evenly spaced.
    many = [(i, rng.randint(0, 30), rng.randint(0, 30)) for i in range(2000)]
    crossing = sum((b2 > b1 and a2 < a1) or (b2 < b1 and a2 > a1) for i, (_, a1, b1) in enumerate(many) for _, a2, b2 in many[:i])
    assert tuple(arrangement.sizes(spark.createDataFrame(many, schema)).first())[:3] == arrangement.closed_form(2000, crossing)
    assert tuple(arrangement.sizes(spark.createDataFrame([], schema)).first()) == (4, 4, 1, 9)
    assert "FlatMapGroupsInPandas" not in QUERIES["arrangement_counts_supplier"](spark, small)._jdf.queryExecution().toString()


def test_insert_and_remove_hold_only_lines_that_can_matter(spark):
    from arrank.operators import arrangement

    rng = random.Random(10)
    points, spec = make(spark, [(i, rng.randint(0, 400), rng.randint(0, 400)) for i in range(1500)] + [(2000 + i, 400, 390) for i in range(30)])
    asked = queries(spark, spec, 16, 12)
    lines = dual.to_lines(points, spec)
    got = arrangement.insert_then_remove(lines, lines.where("tuple_id % 3 = 0").select("tuple_id"), asked, spec)
    want = topk.scan_many(points.where("tuple_id % 3 <> 0"), asked)
    assert sorted(map(tuple, got.collect())) == [r[:3] for r in rows_of(want)]


def test_dominators_are_counted_for_candidates_only(spark):
    import numpy as np

    rng = random.Random(12)
    for m in (3, 30, 1000):
        rows = [(i, rng.randint(0, m), rng.randint(0, m)) for i in range(400)]
        n = [sum(y1 >= x1 and y2 >= x2 and (y1, y2) != (x1, x2) for _, y1, y2 in rows) for _, x1, x2 in rows]
        assert skyband.dominators(*(np.array([r[c] for r in rows]) for c in (1, 2))).tolist() == n
        got = skyband.dominated_counts(spark.createDataFrame(rows, SCHEMA).repartition(3), 7)
        assert sorted(map(tuple, got.collect())) == sorted(r for r, d in zip(rows, n) if d < 7)
    assert skyband.dominators(np.empty(0, np.int64), np.empty(0, np.int64)).tolist() == []
    # Joined were all tuples with all.
    many = skyband.dominated_counts(spark.range(30_000).selectExpr("id as tuple_id", "id % 1000 as x1", "id * 7 % 1009 as x2"), 7)
    assert "LeftOuter, (((y1" not in many._jdf.queryExecution().toString() and many.count() < 500
