"""The pipeline, stage by stage, against brute force on a small fixture."""

import random

import corpus_pipeline
from arrank.llm import decontaminate
from tests.llm.test_operators import brute_matches, brute_pairs, brute_repeats, make, tokens

BAD = ["loser", "idiot", "scum", "moron"]


def fixture(spark, folder):
    rng = random.Random(11)
    text = lambda n: " ".join(f"{rng.choice('bcdfg')}{rng.randrange(4000)}" for _ in range(n))
    rows = [(i, text(rng.randrange(30, 120)), f"src{i % 3}") for i in range(60)]
    toxic = {i: f"{rows[i][1]} {rng.choice(BAD)} {rng.choice(BAD)} {rng.choice(BAD)} you {rng.choice(BAD)}" for i in range(0, 60, 3)}
    rows = [(i, toxic.get(i, t), s) for i, t, s in rows]
    passage, item = text(70), text(25)
    rows += [(100 + i, f"{text(40)} {passage} {text(30)}", "src1") for i in range(4)]
    rows += [(110 + i, rows[i + 1][1] + " more", "src0") for i in range(0, 6)]
    rows += [(120, f"{text(20)} {item} {text(20)}", "src2"), (121, f"{text(20)} {' '.join(item.split()[5:18])}", "src2"), (130, None, None), (131, "", "src0"), (None, "without id", "src1")]
    make(spark, rows).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, 1, int(i in toxic)) for i in range(60)], "doc_id bigint, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([(0, item), (1, text(30)), (2, None)], "item_id bigint, text string").write.parquet(f"{folder}/benchmark.parquet")
    return rows, set(toxic)


def test_stages(spark, tmp_path):
    d = str(tmp_path)
    rows, toxic = fixture(spark, d)
    docs = spark.read.parquet(f"{d}/documents.parquet")
    columns, items = docs.columns, [(r.item_id, r.text) for r in spark.read.parquet(f"{d}/benchmark.parquet").collect()]
    read = lambda df: [(r.doc_id, r.text, r.source) for r in df.collect()]
    by_id = lambda rs: {i: t for i, t, _ in rs}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = read(docs)
        out = stage(spark, docs, d)
        if k < 4:
            assert out.columns == columns, name
        out.write.parquet(f"{d}/stage{k}")
        docs = spark.read.parquet(f"{d}/stage{k}")
        if name == "packing":
            break
        after = by_id(read(docs))
        if name == "toxicity":
            copies = {110 + i for i in range(6) if i + 1 in toxic}
            assert set(by_id(before)) - set(after) == toxic | copies and None in after
        elif name == "ngram_jaccard":
            root = {i: i for i in by_id(before)}
            for a, b in sorted(brute_pairs(before, 4, 0.5)):
                root = {i: min(root[a], root[b]) if r in (root[a], root[b]) else r for i, r in root.items()}
            assert set(after) == {i for i, r in root.items() if i == r}
            assert not {110, 111} & set(after)
        elif name == "suffix_array_dedup":
            _, later = brute_repeats(before, 50)
            assert later and set(after) == set(by_id(before))
            for i, t in by_id(before).items():
                assert tokens(after[i]) == [w for p, w in enumerate(tokens(t)) if (i, p) not in later]
        elif name == "decontamination":
            hit = {i for i, _, _ in brute_matches(before, items, decontaminate.PHRASE, 2)}
            assert hit == {120, 121} and set(after) == set(by_id(before)) - hit
    packed = docs.collect()
    last = [r for r in spark.read.parquet(f"{d}/stage3").collect() if r.doc_id is not None]
    assert sum(r.length for r in packed) == sum(len(tokens(r.text)) + 1 for r in last)
    assert {r.doc_id for r in packed} == {r.doc_id for r in last}
    assert max(r.fill for r in packed) <= 2048


def test_run_is_the_stages_in_turn(spark, small):
    got = corpus_pipeline.run(spark, small)
    assert got.count() > 100 and [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "ngram_jaccard", "suffix_array_dedup", "decontamination", "packing"]


def test_stages_on_odd_rows(spark, tmp_path):
    """Empty tables, rows that repeat, columns with clashing names and a very long text."""
    from pyspark.sql import functions as F

    d = str(tmp_path)
    fixture(spark, d)
    docs = spark.read.parquet(f"{d}/documents.parquet")
    long = make(spark, [(500, " ".join(f"z{i % 977}q{i % 1009}" for i in range(60_000)), "src0")])
    odd = docs.unionByName(docs.where("doc_id IN (1, 2) OR doc_id IS NULL")).unionByName(long)
    for c in ("label", "extra", "spans", "place", "levels", "rep", "__x", "part"):
        odd = odd.withColumn(c, F.lit("kept"))
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        assert stage(spark, odd.limit(0), d).count() == 0
        out = stage(spark, odd, d)
        if k == 4:
            rows = out.where("doc_id = 500").collect()
            assert sum(r.length for r in rows) == 60_001 and out.where("doc_id = 1").count() == 2
            break
        assert out.columns == odd.columns
        got = out.groupBy("doc_id").agg(F.count("*").alias("n"), F.min("label").alias("label")).collect()
        times = {r.doc_id: r.n for r in got}
        assert times[1] == times[2] == 2 and times[None] == 2 and times[500] == 1 and all(r.label == "kept" for r in got)
        assert stage(spark, odd.where("doc_id IS NULL"), d).count() == 2


def test_run_leaves_only_its_result(spark, tmp_path):
    import os

    from arrank.llm.common import shared_folder

    d = str(tmp_path)
    fixture(spark, d)
    own = set(os.listdir(shared_folder(spark).removeprefix("file:")))
    got = corpus_pipeline.run(spark, d)
    assert got.count() > 0
    new = set(os.listdir(shared_folder(spark).removeprefix("file:"))) - own
    assert len(new) == 1 and os.listdir(f"{shared_folder(spark).removeprefix('file:')}/{new.pop()}") == ["packing"]
    for name in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{d}/{name}.parquet").limit(0).write.mode("overwrite").parquet(f"{d}/none/{name}.parquet")
    assert corpus_pipeline.run(spark, f"{d}/none").count() == 0
