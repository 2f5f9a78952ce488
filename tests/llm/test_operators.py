"""Each operator against brute force, and on nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns."""

import itertools
import random
import re

import pytest
from pyspark.sql import functions as F

from arrank.llm import chat, decontaminate, doubling, jaccard, lines, neighbours, packing, repeats, run_index, toxicity, urls
from arrank.llm.jaccard import components

TOKEN = re.compile(r"[a-z0-9\x80-\U0010ffff]+")
DOC = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def words(rng, n, v=40):
    return " ".join(f"w{int(rng.paretovariate(0.7)) % v}" for _ in range(n))


def make(spark, rows):
    return spark.createDataFrame([(i, t, "en", s, None if t is None else len(t)) for i, t, s in rows], DOC)


@pytest.fixture(scope="module")
def corpus():
    """Copies, near copies, shared passages, nulls, empty and long texts."""
    rng = random.Random(5)
    fresh = lambda n: " ".join(f"{rng.choice('bcdfg')}{rng.randrange(3000)}" for _ in range(n))
    out = [(i, fresh(rng.randrange(1, 150)), f"src{i % 3}") for i in range(40)]
    passage = fresh(60)
    for i in range(40, 46):
        out.append((i, f"{fresh(20)}. {passage}, {fresh(rng.randrange(0, 30))}", "src0"))
    for i in range(46, 52):
        base = out[i - 40][1].split()
        if i % 2 and len(base) > 20:
            base[len(base) // 2] = "changed"
        out.append((i, " ".join(base).upper(), "src1"))
    twice = fresh(55)
    out += [(52, f"{twice} between {twice}", "src2"), (53, None, "src0"), (54, "", None), (55, "  \n ", "src1"), (56, "one", "src1"), (57, "One!", "src1")]
    long = fresh(6000)
    out += [(58, long, "src0"), (59, long + " tail", "src0"), (60, "é" * 50_000, "src2"), (None, "no id", "src0")]
    return out


def tokens(t):
    return TOKEN.findall((t or "").lower())


def brute_repeats(rows, length):
    """Covered tokens, and those of windows that are not the first, by document."""
    where = {}
    for i, t in {(i, t or "") for i, t, _ in rows if i is not None}:
        w = tokens(t)
        for p in range(len(w) - length + 1):
            where.setdefault(tuple(w[p : p + length]), set()).add((i, p))
    every, later = set(), set()
    for places in where.values():
        if len(places) > 1:
            for n, (i, p) in enumerate(sorted(places)):
                every |= {(i, p + k) for k in range(length)}
                if n:
                    later |= {(i, p + k) for k in range(length)}
    return every, later


def covered(rows):
    every = {(r.doc_id, k) for r in rows for k in range(r["from"], r["to"])}
    later = {(r.doc_id, k) for r in rows for x in r.extra for k in range(x["from"], x["to"])}
    return every, later


def noisy(spark, corpus, extra=("part", "ids", "text_1", "hashes", "places", "host", "label", "key", "extra", "spans")):
    docs = make(spark, corpus + corpus[40:42])
    for c in extra:
        docs = docs.withColumn(c, F.lit("x"))
    return docs


def test_doubling_and_run_index_find_what_brute_force_finds(spark, corpus):
    docs = noisy(spark, corpus)
    want = brute_repeats(corpus, 50)
    two = doubling.substring_dedup(docs).collect()
    assert covered(two) == want
    assert covered(run_index.run_index_dedup(docs).collect()) == want
    assert max(r.longest for r in two) == 3200  # the two long texts share 6,000 tokens
    by_doc = {r.doc_id: r for r in two}
    assert by_doc[40].longest == 50 and by_doc[52].doc_id == 52


def test_repeats_at_small_lengths(spark):
    rng = random.Random(9)
    rows = [(i, words(rng, rng.randrange(0, 60), 4), "s") for i in range(25)]
    docs = make(spark, rows)
    want = brute_repeats(rows, 8)
    assert covered(doubling.substring_dedup(docs, base=4).collect()) == want
    assert covered(run_index.run_index_dedup(docs, length=8, short=3).collect()) == want


def brute_longest(rows, length, passages):
    """Of each (doc_id, from, to), the greatest of length, twice it, 4 times.. at which a window inside stands at two places."""
    texts = {i: tokens(t) for i, t, _ in rows if i is not None and t}
    out = dict.fromkeys(passages, length)
    while True:
        at = {}
        for i, w in texts.items():
            for k in range(len(w) - length + 1):
                at.setdefault(tuple(w[k : k + length]), []).append((i, k))
        again = [x for places in at.values() if len(places) > 1 for x in places]
        if not again:
            return out
        for i, k in again:
            for d, a, b in passages:
                if d == i and a <= k < b:
                    out[d, a, b] = max(out[d, a, b], length)
        length *= 2


def test_longest_is_that_of_all_windows(spark):
    rng = random.Random(3)
    fresh = lambda n: " ".join(f"v{rng.randrange(10**6)}" for _ in range(n))
    rows, want = [], {}
    for n in (*range(98, 131, 2), *range(198, 231, 4), 400, 405):
        passage = fresh(n)
        for _ in range(2):
            want[len(rows)] = max(x for x in (50, 100, 200, 400) if x <= n)
            rows.append((len(rows), f"{fresh(rng.randrange(60))} {passage} {fresh(rng.randrange(60))}", "s"))
    got = doubling.substring_dedup(make(spark, rows)).collect()
    assert {r.doc_id: r.longest for r in got} == want
    rows += [(1000 + i, words(rng, 300, 3), "s") for i in range(8)]
    got = {(r.doc_id, r["from"], r.to): r.longest for r in doubling.substring_dedup(make(spark, rows), base=4).collect()}
    assert got == brute_longest(rows, 8, list(got))


def test_cutting_repeats_keeps_the_first_and_other_columns(spark, corpus):
    docs = noisy(spark, corpus)
    got = {(r.doc_id, r.lang): r for r in run_index.drop_matches(docs).collect()}
    assert run_index.drop_matches(docs).columns == docs.columns
    _, later = brute_repeats(corpus, 50)
    for i, t, _ in corpus:
        gone = {k for d, k in later if d == i}
        assert tokens(got[i, "en"].text) == [w for k, w in enumerate(tokens(t)) if k not in gone]
        if t is not None and not gone:
            assert got[i, "en"].text == t
    assert got[53, "en"].text is None and got[None, "en"].text == "no id"
    assert all(r.n_chars == len(r.text) for r in got.values() if r.text is not None)
    assert [r.text for r in doubling.drop_repeats(docs).where("doc_id = 59").collect()] == [got[59, "en"].text]


def brute_pairs(rows, n, threshold):
    sets = {}
    for i, t, _ in rows:
        w = tokens(t)
        if i is not None and w:
            sets.setdefault(i, set()).update(tuple(w[k : k + n]) for k in range(len(w) - n + 1)) if len(w) >= n else sets.setdefault(i, set()).add(("=", *w))
    out = {}
    for a, b in itertools.combinations(sorted(sets), 2):
        o = len(sets[a] & sets[b])
        if o and o / len(sets[a] | sets[b]) >= threshold - 1e-12:
            out[a, b] = (o, round(o / len(sets[a] | sets[b]), 9))
    return out


@pytest.mark.parametrize("gram,threshold", [(4, 0.5), (1, 0.3), (2, 0.8)])
def test_jaccard_join_is_exact(spark, corpus, gram, threshold):
    rng = random.Random(gram)
    rows = corpus + [(100 + i, words(rng, rng.randrange(1, 14), 6), "s") for i in range(60)] + [(200 + i, "the same text of many copies here " + "x " * (i % 3), "s") for i in range(30)]
    got = {(r.doc_a, r.doc_b): (r.overlap, round(r.jaccard, 9)) for r in jaccard.jaccard_join(noisy(spark, rows), gram, threshold).collect()}
    assert got == brute_pairs(rows, gram, threshold)


def test_blocks_and_fragments_of_overlaps():
    import numpy as np

    rng = np.random.default_rng(4)
    sets = [np.unique(rng.integers(0, 60, rng.integers(1, 40))).astype(np.uint64) for _ in range(23)]
    want = {(i, j): len(np.intersect1d(sets[i], sets[j])) for i in range(23) for j in range(i + 1, 23)}
    got = [(x, y, n) for block in jaccard.overlaps(sets, columns=7, block=5) for x, y, n in zip(*block)]
    assert {(x, y): n for x, y, n in got} == {k: n for k, n in want.items() if n} and len(got) == sum(n > 0 for n in want.values())
    assert jaccard.level_of(np.array([2, 3, 4, 15, 16, 63, 64, 10**6])).tolist() == [1, 1, 1, 2, 2, 3, 3, 10]


def test_one_of_each_group_stays(spark, corpus):
    docs = noisy(spark, corpus)
    pairs = brute_pairs(corpus, 4, 0.5)
    root = {}

    def find(i):
        while root.get(i, i) != i:
            i = root[i]
        return i

    for a, b in pairs:
        a, b = sorted((find(a), find(b)))
        root[b] = a
    want = sorted(i for i, _, _ in corpus + corpus[40:42] if i is not None and find(i) == i)
    got = jaccard.one_of_each(docs)
    assert got.columns == docs.columns
    assert sorted(r.doc_id for r in got.collect() if r.doc_id is not None) == want
    assert got.where("doc_id IS NULL").count() == 1


def near_copies(rng, n, size=60, changed=3):
    """Texts that differ from one in a few words each, and some that share half of it."""
    base = [f"t{i}" for i in range(size)]
    out = []
    for i in range(n):
        w = list(base)
        for k in rng.sample(range(size), changed):
            w[k] = f"v{rng.randrange(50)}"
        out.append(" ".join(w if i % 10 else w[: size // 2] + [f"o{i}x{k}" for k in range(rng.randrange(5, size))]))
    return out


def test_near_copies_make_pairs_in_proportion(spark, monkeypatch):
    """All that is stored on the way, of 400 near copies, is far from their 80,000 pairs."""
    rows = [(i, t, "s") for i, t in enumerate(near_copies(random.Random(8), 400))]
    most, store = [], jaccard.cut
    monkeypatch.setattr(jaccard, "cut", lambda df: (most.append((got := store(df)).count()), got)[1])
    got = sorted(r.doc_id for r in jaccard.one_of_each(make(spark, rows)).collect())
    monkeypatch.setattr(jaccard, "cut", store)
    pairs = brute_pairs(rows, 4, 0.5)
    linked = spark.createDataFrame(list(pairs), "a bigint, b bigint")
    assert got == sorted({i for i, _, _ in rows} - {r.doc_id for r in components(linked).where("doc_id <> root").collect()})
    assert len(pairs) > 20_000 and max(most) < 30 * len(rows)


def test_groups_whatever_the_bounds(spark, monkeypatch):
    """Every n-gram counts as frequent, one set to compare with, pairs given out at once, sets dealt to chunks and blocks of a few."""
    for name, value in (("LONG", 1), ("HUBS", 1), ("PAIRS", 8), ("CHUNK", 5), ("BLOCK", 4096)):
        monkeypatch.setattr(jaccard, name, value)
    rng = random.Random(9)
    rows = [(i, t, "s") for i, t in enumerate(near_copies(rng, 60, 30, 4))] + [(100 + i, words(rng, rng.randrange(1, 14), 6), "s") for i in range(60)]
    for gram, threshold in ((4, 0.5), (1, 0.4)):
        got = {(r.doc_a, r.doc_b): (r.overlap, round(r.jaccard, 9)) for r in jaccard.jaccard_join(noisy(spark, rows), gram, threshold).collect()}
        assert got == brute_pairs(rows, gram, threshold)


def test_sizes_of_documents_whose_rows_repeat(spark):
    """Rows of one doc_id, equal, overlapping or with nothing in common, in one task and in several."""
    fresh = lambda k: [f"r{k}n{i}" for i in range(20)]
    parts = [fresh(k) for k in range(6)]
    rows = [(1, " ".join(parts[0] + parts[1]), "s"), (1, " ".join(parts[1] + parts[2]), "s"), (2, " ".join(parts[0] + parts[1] + parts[2]), "s"), (3, " ".join(parts[3]), "s"), (3, " ".join(parts[3]), "s"), (4, " ".join(parts[3] + parts[4]), "s"), (-5, " ".join(parts[4]), "s"), (2**62, " ".join(parts[4]), "s"), (-(2**62), "", "s")]
    for tasks in (1, 4):
        got = {(r.doc_a, r.doc_b): (r.overlap, round(r.jaccard, 9)) for r in jaccard.jaccard_join(make(spark, rows).repartition(tasks), 4, 0.4).collect()}
        assert got == brute_pairs(rows, 4, 0.4) and (1, 2) in got and (-5, 2**62) in got


def test_classes_and_links(spark, corpus):
    """One row a document: class and number of links as of all pairs, with copies, near copies, chains and odd rows."""
    rows = corpus + [(200 + i, t, "s") for i, t in enumerate(near_copies(random.Random(4), 80))] + [(300 + i, "the same text of many copies here " + "x " * (i % 3), "s") for i in range(30)]
    docs = noisy(spark, rows)
    got = {r.doc_id: (r.class_id, r.n_links) for r in jaccard.near_classes(docs).collect()}
    pairs = brute_pairs(rows, 4, 0.5)
    root = {r.doc_id: r.root for r in components(spark.createDataFrame(list(pairs), "a bigint, b bigint")).collect()}
    ids = {r.doc_id for r in docs.select("doc_id").collect()} - {None}
    assert got == {i: (root.get(i, i), sum(i in p for p in pairs)) for i in ids}
    assert jaccard.near_classes(docs.limit(0)).count() == 0


def test_op7_rows_and_sql(spark, small):
    """As many rows as documents, whatever the classes; equal to SQL."""
    import duckdb

    import __spark_entry__ as entry

    got = sorted(tuple(r) for r in entry.queries()["op7_ngram_jaccard"](spark, small).select("doc_id", "class_id", "n_links").collect())
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{small}/documents.parquet'")
    assert got == sorted(con.execute(entry.oracle_sql()["op7_ngram_jaccard"]).fetchall())
    assert len(got) == spark.read.parquet(f"{small}/documents.parquet").select("doc_id").distinct().count()


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(0, 40)] + [(100, 102), (102, 101)], "a bigint, b bigint")
    assert {r.doc_id: r.root for r in components(edges).collect()} == {**{i: 0 for i in range(41)}, 100: 100, 101: 100, 102: 100}


def test_components_in_one_task_and_in_rounds(spark, monkeypatch):
    """Up to EDGES edges by one task, beyond by rounds of joins: the same roots, of chains, loops, equal edges and numbers of any sign."""
    rng = random.Random(12)
    pairs = [(rng.randrange(-300, 300), rng.randrange(-300, 300)) for _ in range(250)]
    pairs += [*pairs[:20], (2**62, -(2**62)), (7, 7), (900, 900)] + [(1000 + 7 * i % 60, 1000 + 7 * (i + 1) % 60) for i in range(59)]
    near = {}
    for a, b in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    want = {}
    for i in sorted(near):
        todo = [i] if i not in want else []
        while todo:
            if (k := todo.pop()) not in want:
                want[k] = i
                todo += near[k]
    for edges in (spark.createDataFrame(pairs, "a bigint, b bigint"), spark.createDataFrame([], "a bigint, b bigint")):
        for most in (len(pairs), 0, len(pairs) - 1):
            monkeypatch.setattr(jaccard, "EDGES", most)
            assert {r.doc_id: r.root for r in components(edges).collect()} == (want if edges.count() else {})


def test_components_take_few_jobs(spark):
    """Each job leaves its plan and its threads in the driver for a while; rounds of joins took dozens."""
    edges = spark.createDataFrame([(i, i + 1) for i in range(300)], "a bigint, b bigint")
    spark.sparkContext.setJobGroup("components", "")
    try:
        found = components(edges).count()
        assert found == 301 and len(spark.sparkContext.statusTracker().getJobIdsForGroup("components")) < 10
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


def brute_matches(docs, items, n, slop):
    out = {}
    for i, t, _ in docs:
        w = tokens(t)
        for j, q in {(j, q) for j, q in items if j is not None}:
            q = tokens(q)
            for p in {tuple(q[k : k + n]) for k in range(max(1, len(q) - n + 1))} if q else ():
                for s in range(len(w) - len(p) + 1):
                    if tuple(w[s : s + len(p)]) == p and i is not None:
                        out[i, j, "exact"] = out.get((i, j, "exact"), 0) + 1
    return out


def test_decontamination(spark, corpus):
    rng = random.Random(3)
    base = {i: (t or "").split() for i, t, _ in corpus}
    items = [(1, " ".join(base[40][:40]).upper()), (2, " ".join(base[58][3000:3025])), (3, words(rng, 30)), (4, None), (5, ""), (6, "one"), (None, "x y z"), (1, " ".join(base[40][:40]).upper())]
    near = base[10] if len(base[10]) > 30 else base[58][:60]
    items.append((7, " ".join(near[:14] + near[15:29])))  # the document has one word more
    bench = spark.createDataFrame(items, "item_id bigint, text string").withColumn("start", F.lit(1)).withColumn("kind", F.lit("z"))
    got = decontaminate.matches(noisy(spark, corpus), bench)
    exact = {(r.doc_id, r.item_id, r.kind): r.n_matches for r in got.where("kind = 'exact'").collect()}
    rows = corpus + corpus[40:42]
    assert exact == brute_matches(rows, items, decontaminate.PHRASE, 2)
    hits = {(r.doc_id, r.item_id) for r in got.where("kind = 'near'").collect()}
    assert any(j == 7 for _, j in hits)
    assert decontaminate.matches(noisy(spark, corpus), bench.limit(0)).count() == 0


def test_exact_positions_over_many_blocks(spark):
    rng = random.Random(8)
    docs = [(i, words(rng, 300, 5), "s") for i in range(8)]
    items = [(j, words(rng, 12, 5)) for j in range(40)]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    old = decontaminate.BLOCK
    got = {(r.doc_id, r.item_id, r.kind): r.n_matches for r in decontaminate.matches(make(spark, docs), bench, phrase=4).where("kind = 'exact'").collect()}
    assert got == brute_matches(docs, items, 4, 2) and got and old == 1 << 20


def test_near_matches_by_definition(spark):
    rng = random.Random(12)
    docs = [(i, words(rng, 80, 12), "s") for i in range(6)]
    items = [(j, words(rng, 5, 12)) for j in range(30)]
    slop = 2
    count = {}
    for _, t, _ in docs:
        for w in tokens(t):
            count[w] = count.get(w, 0) + 1
    want = set()
    for i, t, _ in docs:
        w = tokens(t)
        for j, q in items:
            q = tokens(q)
            if any(x not in count for x in q):
                continue
            rare = min(range(len(q)), key=lambda k: (count[q[k]], k))
            for p in (p for p, x in enumerate(w) if x == q[rare]):
                s = p - rare
                places = [[x for x in range(max(0, s + k - slop), min(len(w), s + k + slop + 1)) if w[x] == q[k]] for k in range(len(q))]
                if any(len(set(c)) == len(c) for c in itertools.product(*places)) and not (0 <= s and w[s : s + len(q)] == q):
                    want.add((i, j))
    got = {(r.doc_id, r.item_id) for r in decontaminate.matches(make(spark, docs), spark.createDataFrame(items, "item_id bigint, text string"), phrase=5, slop=slop).where("kind = 'near'").collect()}
    assert got == want and got


def test_line_frequency_by_either_way(spark):
    rows = [(i, f"Shared  LINE\nown {i} line of text that is long enough\n\n", "a") for i in range(6)] + [(10, "shared line", "a"), (11, "shared line\nfoo", "b"), (12, None, "a"), (13, "", None), (14, "z\nz", None), (15, "\n", "a"), (None, "shared line", "a")]
    docs = make(spark, rows + rows[:1]).withColumn("host", F.lit("q")).withColumn("keys", F.lit(1)).withColumn("bad", F.lit(1))
    got = [sorted((r.doc_id, r.text, r.n_lines, r.n_removed) for r in lines.line_frequency(docs, 5, broadcast_bytes=b).collect()) for b in (1 << 20, 0)]
    assert got[0] == got[1]
    assert [r for r in got[0] if r[0] == 0] == [(0, "own 0 line of text that is long enough\n\n", 4, 1)] * 2
    assert {r[0] for r in got[0]} == {0, 1, 2, 3, 4, 5, 11, 14}
    assert lines.line_frequency(docs, 7).where("doc_id = 10").count() == 1
    assert lines.line_frequency(docs.limit(0)).count() == 0


def test_prefix_targets(spark):
    rows = [(1, 0, "system", "s"), (1, 1, "user", "u"), (1, 2, "assistant", "a"), (1, 2, "assistant", "a"), (1, 3, "user", None), (1, 4, "Assistant ", "b"), (1, 5, "assistant", ""), (2, None, None, "x"), (2, 1, "assistant", "y"), (None, 0, "assistant", "z"), (3, 0, "user", "only")]
    conv = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("prompt", F.lit(0)).withColumn("context", F.lit(0))
    got = {(r.conv_id, r.turn): r for r in chat.prefix_targets(conv).collect()}
    assert set(got) == {(1, 2), (1, 4), (2, 1)}
    a = got[1, 4]
    assert a.n_context == 4 and a.prompt == "<|system|>\ns<|end|>\n<|user|>\nu<|end|>\n<|assistant|>\na<|end|>\n<|user|>\n<|end|>\n<|assistant|>\n"
    assert a.example[a.train_from : a.train_to] == "b<|end|>" and got[2, 1].prompt.startswith("<|unknown|>\nx")
    assert chat.prefix_targets(conv.limit(0)).count() == 0


def test_url_filter_holds_out(spark):
    seed = urls.seed_rows()
    held = [r for k, r in enumerate(seed) if k % 7 == 2]
    train = spark.createDataFrame([r for k, r in enumerate(seed) if k % 7 != 2], "url string, label int")
    pages = spark.createDataFrame([(i, u) for i, (u, _) in enumerate(held)] + [(900, None), (901, ""), (None, "https://news.example.com/a"), (902, "x" * 100_000)], "page_id bigint, url string").withColumn("host", F.lit(1)).withColumn("score", F.lit("s"))
    got = {r.page_id: r for r in urls.url_filter(pages, train).collect()}
    right = sum(got[i].keep == (y == 0) for i, (_, y) in enumerate(held))
    assert right / len(held) > 0.9
    assert got[900].score is None and not got[900].keep and not got[901].keep and got[None].score is not None and 902 in got
    assert urls.url_filter(pages.limit(0), train).count() == 0


def test_packing_holds_every_token_once(spark, corpus):
    docs = noisy(spark, corpus)
    rows = packing.pack(docs, capacity=128, shard=16).collect()
    fill = {}
    for r in rows:
        fill[r.bin_id] = fill.get(r.bin_id, 0) + r.length
    assert max(fill.values()) <= 128 and all(fill[r.bin_id] == r.fill for r in rows)
    pieces = {}
    for r in rows:
        pieces.setdefault(r.doc_id, []).append((r["from"], r.length))
    for i, t, _ in corpus:
        if i is not None:
            times = 2 if i in (40, 41) else 1
            want = len(re.findall(r"[a-zA-Z0-9\x80-\U0010ffff]+", t or "")) + 1
            got = sorted(pieces[i])[::times]
            assert sum(n for _, n in got) == want and [a for a, _ in got] == [128 * k for k in range(len(got))]
            assert len(pieces[i]) == times * len(got)
    places = sorted((r.bin_id, r.place) for r in rows)
    assert len(set(places)) == len(places)
    assert len(fill) <= sum(fill.values()) / 128 * 1.15 + 8
    assert packing.pack(docs.limit(0)).count() == 0


@pytest.fixture(scope="module")
def labelled(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    return docs, labels, F.xxhash64("doc_id") % 4 == 0


def test_toxicity_on_held_out_labels(labelled):
    docs, labels, held = labelled
    got = toxicity.toxicity(docs, labels.where(~held)).join(labels.where(held).select("doc_id", F.col("toxic").alias("y")), "doc_id").select("toxic", "y", "p_quality", "p_toxic").collect()
    hit = sum(r.toxic and r.y == 1 for r in got)
    assert hit / sum(r.y == 1 for r in got) > 0.9 and hit / max(1, sum(r.toxic for r in got)) > 0.9


def test_neighbours_on_held_out_labels(labelled):
    docs, labels, held = labelled
    got = neighbours.neighbour_quality(docs, labels.where(~held)).join(labels.where(held).select("doc_id", "quality"), "doc_id").collect()
    right = [sum(r.keep == (r.quality == q) if q else (not r.keep) for r in got if r.quality == q) / sum(r.quality == q for r in got) for q in (0, 1)]
    assert min(right) > 0.85, right


def test_classifiers_on_odd_rows(spark, corpus):
    docs = noisy(spark, corpus, ("label", "p_toxic", "score", "words", "b", "c"))
    some = spark.createDataFrame([(i, i % 2, (i + 1) % 2) for i in range(0, 40)] + [(3, None, None), (None, 1, 1), (9999, 1, 1)], "doc_id bigint, quality int, toxic int")
    n = len([1 for i, _, _ in corpus if i is not None]) + 2
    for own in (some, some.limit(0), some.where("toxic = 1")):
        a = toxicity.toxicity(docs, own).collect()
        b = neighbours.neighbour_quality(docs, own).collect()
        assert len(a) == len(b) == n
        assert not any(r.toxic for r in a if r.doc_id in (53, 54, 55))
        assert all(0 <= r.score <= 1 for r in b)
    assert not any(r.toxic for r in toxicity.toxicity(docs, some.limit(0)).collect())
    assert toxicity.toxicity(docs.limit(0), some).count() == 0 and neighbours.neighbour_quality(docs.limit(0), some).count() == 0


def test_chain_learns_from_out_of_fold_probabilities():
    import numpy as np

    rng = np.random.default_rng(0)
    x = rng.integers(0, 2, (400, 5)).astype(np.float32)
    y = np.column_stack([x[:, 0], x[:, 0] * x[:, 1], np.maximum(x[:, 0], x[:, 2])])
    w = toxicity.fit_chain(x, y, np.arange(400) % 4, 1e-4)
    assert [len(v) for v in w] == [6, 7, 8]
    p = toxicity.Chain(np.empty(0), w).probabilities(x)
    assert ((p > 0.5) == y).mean() > 0.98


def test_neighbour_votes_are_exact():
    import numpy as np

    rng = np.random.default_rng(1)
    unit = lambda m: (m / np.linalg.norm(m, axis=1, keepdims=True)).astype(np.float32)
    s = neighbours.Space(None, None, unit(rng.standard_normal((50, 6))), rng.integers(0, 2, 50).astype(float), 7)
    s.vectors[10] = s.vectors[11] = s.vectors[12]
    v = unit(rng.standard_normal((30, 6)))
    got = s.vote(v, block=4)
    for x, g in zip(v, got):
        c = s.vectors @ x
        last = np.sort(c)[-7]
        use = (c >= last - 1e-6) & (c > 0)
        assert abs(g - (c[use] * s.labels[use]).sum() / c[use].sum()) < 1e-4


def test_empty_documents_table(spark, corpus):
    none = make(spark, corpus).limit(0)
    assert doubling.substring_dedup(none).count() == 0 and run_index.run_index_dedup(none).count() == 0 and jaccard.jaccard_join(none).count() == 0
    assert jaccard.one_of_each(none).count() == 0 and run_index.drop_matches(none).count() == 0
    assert decontaminate.matches(none, spark.createDataFrame([(1, "a b c")], "item_id bigint, text string")).count() == 0
    assert repeats.find_anchors(none, 3, 7).count() == 0


def test_a_text_of_one_word_is_sent_once(spark):
    rows = [(i, f"head{i} " + f"word{i % 2} " * 700 + f"tail{i}", "s") for i in range(6)] + [(9, "solo " * 49, "s")]
    want = brute_repeats(rows, 50)
    assert covered(run_index.run_index_dedup(make(spark, rows)).collect()) == want
    assert covered(doubling.substring_dedup(make(spark, rows)).collect()) == want


def brute_url_features(url):
    """Counts of the marked n-grams of host and path, by bucket, and scaled to length 1, in plain integers."""
    import math

    u = re.sub(r"[?#].*$", "", re.sub(r"^[a-z][a-z0-9+.-]*://", "", (url or "").strip().lower()))
    host = u.split("/", 1)[0]
    out, m64 = {}, (1 << 64) - 1

    def mix(x):
        x ^= x >> 30
        x = x * 0xBF58476D1CE4E5B9 & m64
        x ^= x >> 27
        x = x * 0x94D049BB133111EB & m64
        return x ^ (x >> 31)

    for text, seed in ((host, 11), (u[len(host) :], 23)):
        marked, part = b"\x01" + text.encode() + b"\x01", {}
        for n in urls.SIZES:
            for i in range(len(marked) - n + 1):
                h = seed
                for c in marked[i : i + n]:
                    h = (h * 1_000_003 + c) & m64
                k = mix((h + n - 1) & m64) % urls.BUCKETS
                part[k] = part.get(k, 0) + 1
        for k, v in part.items():
            out[k] = out.get(k, 0) + math.sqrt(v / sum(part.values()))
    return out


def test_url_scores_by_brute_force(spark):
    import math

    rows = [(0, "HTTPS://M.Casino-Win.example.com/de/1910?utm=feed"), (1, "ththat.example.net/es/9490#top"), (2, "http://a"), (3, "http://ab/é/ü"), (4, "ftp://x.y/" + "long/" * 500), (5, " http://b.c/d ")]
    seed = spark.createDataFrame(urls.seed_rows(), "url string, label int")
    w = urls.train(seed)
    got = {r.page_id: r.score for r in urls.url_filter(spark.createDataFrame(rows, "page_id bigint, url string"), seed).collect()}
    for i, u in rows:
        z = sum(float(w[k]) * v for k, v in brute_url_features(u).items()) + float(w[-1])
        assert abs(got[i] - 1 / (1 + math.exp(-z))) < 1e-5
    # The fit is at rest: the gradient of the weighted loss on the built-in table, computed one address at a time, is near nothing.
    table = urls.seed_rows()
    share = sum(y for _, y in table) / len(table)
    slope = {}
    for u, y in table:
        f = brute_url_features(u)
        p = 1 / (1 + math.exp(-sum(float(w[k]) * v for k, v in f.items()) - float(w[-1])))
        for k, v in f.items():
            slope[k] = slope.get(k, 0) + (p - y) * v * (0.5 / share if y else 0.5 / (1 - share)) / len(table)
    assert max(abs(g + 1e-4 * float(w[k])) for k, g in slope.items()) < 2e-3


def test_bad_hosts_of_the_pages_rank_first(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    got = urls.url_filter(pages).select("url", "score").collect()
    bad = [r.score for r in got if re.search("casino|free-bets|cheap|replica|payday|xxx", r.url)]
    good = [r.score for r in got if not re.search("[a-z]-[a-z]", r.url)]
    assert bad and min(bad) > max(good)


def test_labelled_urls_from_files(spark, tmp_path):
    rows = spark.createDataFrame(urls.seed_rows()[:40], "url string, label int")
    rows.write.parquet(str(tmp_path / "p"))
    rows.coalesce(1).write.option("header", True).csv(str(tmp_path / "c.csv"))
    assert urls.labelled_urls(spark, str(tmp_path / "p")).count() == urls.labelled_urls(spark, str(tmp_path / "c.csv")).count() == 40


def test_run_index_counts_by_backward_search():
    import numpy as np

    rng = np.random.default_rng(2)
    t = np.r_[np.tile(rng.integers(0, 3, 12), 6), rng.integers(0, 3, 30), 5]
    index = run_index.RunIndex.build(t)
    for _ in range(60):
        i, n = int(rng.integers(0, len(t) - 8)), int(rng.integers(1, 8))
        p = t[i : i + n] if rng.random() < 0.7 else rng.integers(0, 4, n)
        assert index.count(p) == sum((t[k : k + n] == p).all() for k in range(len(t) - n + 1))
    sa, _ = run_index.suffix_array(t)
    where = np.empty(len(t), int)
    where[sa] = np.arange(len(t))
    for ps, above, below, up in index.stream(block=7):
        for p, a, b, u in zip(ps, above, below, up):
            same = lambda q: next((k for k in range(len(t)) if max(p, q) + k >= len(t) or t[p + k] != t[q + k]), 0)
            assert a == (same(sa[where[p] - 1]) if where[p] else 0) and (not a or u == sa[where[p] - 1])
            assert b == (same(sa[where[p] + 1]) if where[p] + 1 < len(t) else 0)


def test_chain_takes_more_categories_and_unknown_labels(spark):
    rng = random.Random(6)
    bad, worse = ["vile", "rotten", "foul"], ["threat", "harm"]
    rows, labels = [], []
    for i in range(300):
        w = [f"n{rng.randrange(200)}" for _ in range(30)]
        toxic, threat = i % 3 == 0, i % 6 == 0
        w += [rng.choice(bad)] * toxic + [rng.choice(worse)] * threat
        rng.shuffle(w)
        rows.append((i, " ".join(w), "s"))
        labels.append((i, None if i % 5 == 1 else int(threat), int(toxic)))
    docs = make(spark, rows)
    own = spark.createDataFrame(labels, "doc_id bigint, threat int, toxic int")
    got = {r.doc_id: r for r in toxicity.toxicity(docs, own, categories=("threat", "toxic")).collect()}
    assert sum(got[i].toxic == (i % 3 == 0) for i in got) > 290 and sum((got[i].p_threat > 0.5) == (i % 6 == 0) for i in got) > 285


def test_training_leaves_the_driver_no_sample(spark):
    """What the driver's Python held to fit the chain goes back to the system before the documents are judged."""
    docs = spark.range(3000).selectExpr("id AS doc_id", "concat_ws(' ', transform(sequence(1, 1500), i -> concat('w', cast(pmod(xxhash64(id, i), 200000) AS string)))) AS text")
    labels = spark.range(3000).selectExpr("id AS doc_id", "1 AS quality", "CAST(id % 3 = 0 AS int) AS toxic")
    held = lambda: int(re.search(r"VmRSS:\s+(\d+)", open("/proc/self/status").read())[1]) / 1024
    before = held()
    toxicity.toxicity(docs, labels)
    assert held() - before < 60


def brute_toxicity(rows, chain):
    """Presence of cues and the chain of models, one document and one word at a time."""
    import math

    from arrank.llm import kernels as K

    out = {}
    vocabulary = chain.vocabulary.tolist()
    for i, t, _ in rows:
        have = set()
        for w in re.findall(r"[a-z0-9\x80-\U0010ffff]+", (t or "").lower()):
            import numpy as np

            raw = np.frombuffer(w.encode(), np.uint8)
            have.add(K.hash_one(w))
            have.add(int(K.prefix_hashes(raw, np.array([0]), np.array([len(raw)]), toxicity.BEGINNING)[0]))
        x = [float(v in have) for v in vocabulary]
        for w in chain.weights:
            x.append(1 / (1 + math.exp(-sum(float(a) * b for a, b in zip(w[:-1], x)) - float(w[-1]))))
        out[i] = x[len(vocabulary) :]
    return out


def test_toxicity_by_brute_force(spark, corpus):
    docs = make(spark, [r for r in corpus if r[0] is not None])
    labels = spark.createDataFrame([(i, i % 2, int(i % 3 == 0)) for i in range(40)], "doc_id bigint, quality int, toxic int")
    chain = toxicity.train_chain(docs, labels)
    want = brute_toxicity([r for r in corpus if r[0] is not None], chain)
    for r in toxicity.toxicity(docs, labels, chain=chain).collect():
        assert max(abs(a - b) for a, b in zip(want[r.doc_id], (r.p_quality, r.p_toxic))) < 1e-4


def test_neighbour_quality_by_brute_force(spark):
    """Every step again with dense matrices: counts of all documents, the space, cosines and votes."""
    import numpy as np

    rng = random.Random(4)
    rows = [(i, " ".join(rng.choice(("alpha", "beta", "gamma", "delta") if i % 2 else ("one", "two", "three", "four", "five")) + str(rng.randrange(9)) for _ in range(rng.randrange(5, 40))), "s") for i in range(80)]
    docs, labels = make(spark, rows), spark.createDataFrame([(i, i % 2) for i in range(0, 60)], "doc_id bigint, quality int")
    from arrank.llm import kernels as K
    import pyarrow as pa

    space = neighbours.fit_space(docs, labels, n_terms=4096, dimensions=80)
    buf, offs = K.utf8(pa.array([t for _, t, _ in rows]))
    r, b, c = neighbours.terms(buf, offs, 4096)
    counts = np.zeros((80, 4096))
    counts[r, b] = c
    idf = np.log(81 / ((counts > 0).sum(0) + 1)) + 0.05
    assert np.allclose(idf, space.idf)
    # With as many dimensions as labelled documents the space holds their span whole, so that cosines there are those of the terms.
    x = np.log1p(counts) * idf
    basis = np.linalg.svd(x[:60] / np.linalg.norm(x[:60], axis=1, keepdims=True), full_matrices=False)[2][:60]
    y = x @ basis.T
    y /= np.linalg.norm(y, axis=1, keepdims=True)
    cosine = y @ y[:60].T
    got = {q.doc_id: q.score for q in neighbours.neighbour_quality(docs, labels, space=space).collect()}
    for i in range(80):
        last = np.sort(cosine[i])[-15]
        use = (cosine[i] >= last - 1e-6) & (cosine[i] > 0)
        want = (cosine[i][use] * (np.arange(60)[use] % 2)).sum() / cosine[i][use].sum()
        assert abs(got[i] - want) < 0.02
