"""More than two attributes: an index for each pair, lists merged by the threshold rule; no answer is given unproven."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from arrank.functions.spec import RankSpec, score
from arrank.operators import topk
from arrank.operators.index import CROWD, Index, KExceedsCap, build_deep
from arrank.sources.store import cut


def plan_pairs(d: int) -> list[tuple[int, ...]]:
    """(0, 1), (2, 3), ..; the last attribute of an odd number stands alone."""
    return [tuple(range(i, min(i + 2, d))) for i in range(0, d, 2)]


@dataclass
class PairIndex:
    spec: RankSpec
    points: DataFrame
    pairs: list[tuple[int, ...]]
    indexes: list[Index | DataFrame]
    cap: int
    n: int
    table: DataFrame

    def lists(self, queries: DataFrame, depth: int) -> DataFrame:
        """query_id, pair, pos, tuple_id, part: the best ``depth`` of each pair by its part of the score. A single attribute has one order for all queries, kept as a table of ``cap`` rows."""
        if depth > self.cap:
            raise KExceedsCap(f"depth {depth}, the lists keep {self.cap}")
        out, asked = [], []
        for n, (pair, index) in enumerate(zip(self.pairs, self.indexes)):
            w = [F.col(f"w{p + 1}") for p in pair]
            if isinstance(index, DataFrame):
                both = index.where(F.col("pos") <= depth).crossJoin(F.broadcast(queries.select("query_id", w[0].alias("w"))))
                out.append(both.select("query_id", F.lit(n).alias("pair"), "pos", "tuple_id", (F.col("w") * F.col("x")).alias("part")))
                continue
            # Zero weights have lists of their own, the limits.
            strip = F.when(w[1] <= 0, -1).when(w[0] <= 0, -2).otherwise(index.strip_at(*w)).cast("bigint")
            hi = [F.lit(a.hi).cast("bigint") for a in index.spec.attributes]
            asked.append(F.struct(F.lit(n).alias("pair"), strip.alias("strip_id"), w[0].alias("v1"), w[1].alias("v2"), hi[0].alias("h1"), hi[1].alias("h2")))
        # All pairs by one join and one window: each plan of its own costs the driver's memory.
        routed = queries.select("query_id", F.explode(F.array(*asked)).alias("q")).select("query_id", "q.*")
        kept = self.table.where(F.col("kind").isin("line", "limit") & (F.col("rank").isNull() | (F.col("rank") <= depth))).select(F.col("plane").alias("pair"), "strip_id", "tuple_id", "a", "b")
        part = (F.col("h1") - F.col("b")) * F.col("v1") + (F.col("h2") - F.col("a")) * F.col("v2")
        hit = routed.join(kept, ["pair", "strip_id"]).select("query_id", "pair", "tuple_id", part.alias("part"))
        order = Window.partitionBy("query_id", "pair").orderBy(F.desc("part"), "tuple_id")
        best = hit.withColumn("pos", F.row_number().over(order).cast("bigint")).where(F.col("pos") <= depth)
        return reduce(DataFrame.unionByName, out, best.select("query_id", "pair", "pos", "tuple_id", "part"))


def depth_needed(n: int, k: int, lists: int) -> int:
    """About how deep the merge of so many uncorrelated lists of n tuples goes for k answers: n^((l - 1) / l) * k^(1 / l) is the order, and a little over half of it was enough in all runs."""
    return math.ceil(0.55 * n ** ((lists - 1) / lists) * k ** (1 / lists))


def pair_index(points: DataFrame, spec: RankSpec, cap: int | None = None, k: int = 5, **options) -> PairIndex:
    """Each pair has lists of its own cap: the threshold rule may need to go far deeper than k, and the deeper the more tuples there are.

    The cap is by default the depth that uncorrelated lists need for k answers. So deep a list is most of what survives
    in its strip, and the runs of a strip grow with the square of the cap: strips of at most 2 * cap survivors (or
    CROWD) are kept without runs, and a lookup ranks them. The points are stored, as each pass reads them again.
    """
    points = cut(points)
    pairs, n = plan_pairs(len(spec.attributes)), points.count()
    cap = cap or max(40, min(n, depth_needed(n, k, len(pairs))))
    indexes, table = build_deep(points, spec, [p for p in pairs if len(p) == 2], cap, **{"crowd": max(CROWD, 2 * cap), **options})
    for pair in pairs[len(indexes) :]:
        best = points.select("tuple_id", F.col(f"x{pair[0] + 1}").alias("x")).orderBy(F.desc("x"), "tuple_id").limit(cap)
        indexes.append(cut(best.withColumn("pos", F.row_number().over(Window.orderBy(F.desc("x"), "tuple_id")).cast("bigint"))))
    return PairIndex(spec, points, pairs, indexes, cap, n, table)


def threshold_topk(index: PairIndex, queries: DataFrame, depth: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Answers (query_id, rank, tuple_id, score) and how they came about (query_id, depth, sorted_accesses, random_accesses, exhausted).

    Round by round the lists are read to twice the depth. A query stops when its k-th total is above the sum of the
    lists' last parts: no unseen tuple can reach that. Lists that end at the cap are exhausted; then the tuples
    that reach the k-th total so far are found by one filtered pass. Weights must be above zero.
    """
    weights, names = topk.query_weights(queries), index.spec.names
    open_, answers, notes = queries, [], []
    depth = depth or max(40, index.cap // 2)
    while True:
        depth = min(depth, index.cap)
        lists = cut(index.lists(open_, depth))
        seen = lists.select("query_id", "tuple_id").distinct()
        # Random access: full vectors of the few tuples seen. Their table's size is known, so the planner broadcasts it while it is small.
        total = index.points.join(seen.join(F.broadcast(open_), "query_id"), "tuple_id").select("query_id", "k", "tuple_id", score(weights, names).alias("score"))
        order = Window.partitionBy("query_id")
        numbered = total.withColumn("random_accesses", F.count("*").over(order)).withColumn("rank", F.row_number().over(order.orderBy(F.desc("score"), "tuple_id")).cast("bigint"))
        kept = cut(numbered.where(F.col("rank") <= F.col("k")).select("query_id", "rank", "tuple_id", "score", "random_accesses"))
        best = kept.drop("random_accesses")
        kth = kept.groupBy("query_id").agg(F.min("score").alias("kth"), F.count("*").alias("n"), F.max("random_accesses").alias("random_accesses"))
        last = lists.groupBy("query_id", "pair").agg(F.min("part").alias("part"), F.count("*").alias("m")).groupBy("query_id").agg(F.sum("part").alias("bound"), F.min("m").alias("m"), F.sum("m").alias("sorted_accesses"))
        rule = ((F.col("n") >= F.col("k")) & (F.col("kth") > F.col("bound"))) | (F.col("m") >= index.n)
        state = cut(open_.join(kth, "query_id").join(last, "query_id").withColumn("done", rule).withColumn("depth", F.lit(depth)))
        final = depth >= index.cap
        closed = state.where("done")
        answers.append(best.join(F.broadcast(closed.select("query_id")), "query_id", "left_semi"))
        note = state if final else closed
        notes.append(note.select("query_id", F.col("depth").cast("bigint").alias("depth"), "sorted_accesses", "random_accesses", (~F.col("done")).alias("exhausted")))
        rest = state.where("NOT done")
        if rest.isEmpty():
            break
        if final:
            answers.append(finish_by_scan(index, rest))
            break
        open_ = rest.select(*queries.columns)
        depth *= 2
    union = lambda dfs: reduce(DataFrame.unionByName, dfs)
    return union(answers), union(notes)


def finish_by_scan(index: PairIndex, rest: DataFrame) -> DataFrame:
    """One pass over the tuples for queries whose lists ran dry: only those that reach the k-th total so far are ranked."""
    weights = topk.query_weights(rest)
    both = index.points.crossJoin(F.broadcast(rest.select("query_id", "k", "n", "kth", *(c for c in rest.columns if c[0] == "w" and c[1:].isdigit()))))
    scored = both.select("query_id", "k", "n", "kth", "tuple_id", score(weights, index.spec.names).alias("score"))
    return topk.ranked(scored.where((F.col("n") < F.col("k")) | (F.col("score") >= F.col("kth"))).select("query_id", "k", "tuple_id", "score"))
