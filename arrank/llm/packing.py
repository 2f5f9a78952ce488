"""Best-fit packing improved by local search: moves and exchanges between bins with room, until bins empty."""

from __future__ import annotations

import bisect

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.llm import kernels as K
from arrank.llm.common import cut, texts

CAPACITY, SHARD = 2048, 4096


def best_fit(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """Bin of each item: longest first, each into the fullest bin that takes it."""
    out = np.empty(len(sizes), np.int64)
    free: list[tuple[int, int]] = []  # (room, bin), sorted
    bins = 0
    for i in np.argsort(-sizes, kind="stable"):
        s = int(sizes[i])
        at = bisect.bisect_left(free, (s, -1))
        if at < len(free):
            room, b = free.pop(at)
        else:
            room, b, bins = capacity, bins, bins + 1
        out[i] = b
        if room > s:
            bisect.insort(free, (room - s, b))
    return out


def local_search(sizes: np.ndarray, bins: np.ndarray, capacity: int) -> tuple[np.ndarray, int]:
    """Bins after moves and exchanges, each of which raises the sum of squared fills; and how many were made.

    Bins with room are taken from the emptiest on. For each of its items the best of these is sought:
    a move to another bin, an exchange with a smaller item, with two items together smaller, or of two
    of its items with one. It ends when none is left; as the sum is a bounded integer, it does end.
    """
    bins = bins.copy()
    fill = np.bincount(bins, sizes)
    fill = fill.astype(np.int64)
    steps, again = 0, True
    while again:
        again = False
        for a in np.argsort(fill, kind="stable"):
            while 0 < fill[a] < capacity:
                # Gives to a bin that is not a and gets fuller than a was: raise of the sum is 2 d (fill_b + d - fill_a) for d units given.
                open_bin = (fill < capacity) & (fill > 0)
                open_bin[a] = False
                mine = np.flatnonzero(bins == a)
                found = _best(sizes, bins, fill, open_bin, mine, int(a), capacity)
                if found is None:
                    break
                go, come, b = found
                d = int(sizes[go].sum() - sizes[come].sum())
                bins[go], bins[come] = b, a
                fill[a] -= d
                fill[b] += d
                steps, again = steps + 1, True
    used, renamed = np.unique(bins, return_inverse=True)
    return renamed, steps


def _best(sizes, bins, fill, open_bin, mine, a, capacity):
    """The step with the largest raise: items that go from a, items that come, and the other bin."""
    best, gain = None, 0
    room = np.where(open_bin, capacity - fill, -1)
    there = np.flatnonzero(open_bin[bins])
    given = sizes[mine]
    own = np.unique(given, return_index=True)
    raise_of = lambda d, b: np.where((d > 0) & (d <= room[b]), 2 * d * (fill[b] + d - fill[a]), 0)

    def consider(d, b, go, come):
        nonlocal best, gain
        if len(d):
            g = raise_of(d, b)
            k = int(np.argmax(g))
            if g[k] > gain:
                best, gain = (go(k), come(k), int(b[k])), int(g[k])

    targets = np.flatnonzero(open_bin)
    pair_i, pair_j = _pairs(bins, there, sizes, given.max() if len(given) else 0)
    two = sizes[pair_i] + sizes[pair_j]
    for s, at in zip(*own):
        i = mine[at]
        nothing = np.empty(0, np.int64)
        consider(np.full(len(targets), s), targets, lambda k: np.array([i]), lambda k: nothing)
        consider(s - sizes[there], bins[there], lambda k: np.array([i]), lambda k: there[k : k + 1])
        consider(s - two, bins[pair_i], lambda k: np.array([i]), lambda k: np.array([pair_i[k], pair_j[k]]))
    # Two of mine for one of theirs: one pair of each sum.
    if len(mine) > 1:
        x, y = np.triu_indices(len(mine), 1)
        sums, at = np.unique(given[x] + given[y], return_index=True)
        for s, k2 in zip(sums, at):
            go = np.array([mine[x[k2]], mine[y[k2]]])
            consider(s - sizes[there], bins[there], lambda k: go, lambda k: there[k : k + 1])
    return best


def _pairs(bins, there, sizes, most):
    """Pairs of items of one open bin that are together smaller than ``most``."""
    small = there[sizes[there] < most]
    small = small[np.argsort(bins[small], kind="stable")]
    if not len(small):
        return small, small
    b = bins[small]
    last = np.searchsorted(b, b, "right")
    count = last - np.arange(len(small)) - 1
    i = np.repeat(np.arange(len(small)), count)
    j = i + 1 + K.ranges(count)
    ok = sizes[small[i]] + sizes[small[j]] < most
    return small[i[ok]], small[j[ok]]


def lengths(docs: DataFrame) -> DataFrame:
    """doc_id and length: words, and one for the document's end."""

    def count(batches):
        for rows, buf, offs in K.text_chunks(batches):
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(np.diff(K.spans(buf, offs)[2]) + 1)], names=["doc_id", "length"])

    return texts(docs, False).mapInArrow(count, "doc_id bigint, length bigint")


def pack(docs: DataFrame, capacity: int = CAPACITY, shard: int = SHARD) -> DataFrame:
    """Bins of at most ``capacity`` tokens: one row per piece with bin_id, place in the bin, doc_id, from (first token), length and fill of the bin.

    A document longer than a bin is cut into pieces of ``capacity`` and a rest; a full piece is a bin of
    its own. Pieces are dealt by their id's hash into shards of about ``shard`` pieces and each shard is
    packed alone, so that the search's cost grows with the input and each shard wastes at most a bin or
    so. An empty or null text takes the one token of its end. Rows without doc_id are left out, repeated
    rows are packed as often as they come, other columns are ignored; no rows, no bins. Ties go by length,
    then doc_id and start.
    """
    sized = cut(lengths(docs))
    whole = F.expr(f"length DIV {capacity}")
    pieces = sized.withColumn("k", F.explode(F.sequence(F.lit(0), whole))).select(
        "doc_id", (F.col("k") * capacity).cast("bigint").alias("from"), F.least(F.lit(capacity).cast("bigint"), F.col("length") - F.col("k") * capacity).alias("length")
    )
    pieces = pieces.where("length > 0")
    full = pieces.where(F.col("length") == capacity).withColumn("bin_id", F.concat_ws("-", F.lit("full"), "doc_id", "from"))
    # Repeated rows would share a bin's name; number them.
    part = pieces.where(F.col("length") < capacity)
    count = part.count()
    shards = max(1, -(-count // shard))
    part = part.withColumn("shard", F.pmod(F.xxhash64("doc_id", "from"), F.lit(shards)))

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", "doc_id", "from"], ascending=[False, True, True]).reset_index(drop=True)
        sizes = pdf["length"].to_numpy(np.int64)
        bins, _ = local_search(sizes, best_fit(sizes, capacity), capacity)
        fill = np.bincount(bins, sizes).astype(np.int64)
        order = np.argsort(bins, kind="stable")
        place = np.empty(len(bins), np.int64)
        place[order] = K.ranges(np.bincount(bins))
        return pd.DataFrame({"bin_id": [f"{s}-{b}" for s, b in zip(pdf["shard"], bins)], "place": place, "doc_id": pdf["doc_id"], "from": pdf["from"], "length": sizes, "fill": fill[bins]})

    schema = "bin_id string, place bigint, doc_id bigint, `from` bigint, length bigint, fill bigint"
    packed = part.groupBy("shard").applyInPandas(solve, schema)
    alone = full.groupBy("bin_id", "doc_id", "from", "length").agg(F.count("*").alias("times")).withColumn("time", F.explode(F.sequence(F.lit(1), F.col("times").cast("int"))))
    alone = alone.select(
        F.when(F.col("time") == 1, F.col("bin_id")).otherwise(F.concat_ws("-", "bin_id", "time")).alias("bin_id"), F.lit(0).cast("bigint").alias("place"), "doc_id", "from", "length", F.col("length").alias("fill")
    )
    return packed.unionByName(alone)
