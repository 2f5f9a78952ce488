"""Substring dedup by level-wise doubling.

Level by level, windows of one length that repeat are the candidates of twice that length: a window can only repeat
if every window of half its length in it does. A level is one exchange: candidates go to the part of their hash, what
repeats there goes back to its document. It ends when no document has enough neighbouring windows left.

The texts are read twice: for the shortest windows and to keep what surrounds those that repeat, as token hashes
(``regions``). All longer levels read these alone.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.llm import kernels as K
from arrank.llm.common import PACKED, Packer, by_part, partitions, stored, unpack
from arrank.llm.repeats import binaries, cut_spans, places_of, repeated_entries, with_anchors

BASE = 25


def regions(docs: DataFrame, base: int) -> DataFrame:
    """doc_id, start and tokens (32-bit hashes): what the windows of twice ``base`` tokens that hold a repeated window of ``base`` cover. Stored."""
    length = 2 * base

    def around(batches):
        for rows, buf, offs in K.text_chunks(batches):
            tokens, first = K.tokenise(buf, offs)
            found = places_of(rows, first)
            row = np.searchsorted(first, found, "right") - 1
            row, a, b = K.union(row, np.maximum(found - (length - base), first[row]), np.minimum(found + length, first[row + 1]))
            long = b - a >= length
            row, a, n = row[long], a[long], (b - a)[long]
            small = (tokens >> np.uint64(32)).astype(np.uint32)[np.repeat(a, n) + K.ranges(n)]
            yield pa.RecordBatch.from_arrays([pa.array(K.longs(rows.column(0))[row]), pa.array(a - first[row]), binaries(small, np.r_[0, np.cumsum(n)])], names=["doc_id", "start", "tokens"])

    return stored(with_anchors(docs, base, length).mapInArrow(around, "doc_id bigint, start bigint, tokens binary"), "regions")


def _lists(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of all binary values of a column, and how many each has."""
    raw = column.to_pylist()
    return np.frombuffer(b"".join(raw), np.uint32), np.array([len(x) // 4 for x in raw], np.int64)


def _candidates(alive: np.ndarray, first: np.ndarray, half: int) -> np.ndarray:
    """Positions from which ``half`` + 1 neighbours in one row are alive: where windows of twice ``half`` can repeat."""
    total = np.cumsum(np.r_[0, alive])
    at = np.flatnonzero(alive & (K.room(first, len(alive)) >= 2 * half))
    return at[total[at + half + 1] - total[at] == half + 1]


def level(own: DataFrame, before: DataFrame | None, length: int) -> DataFrame:
    """Windows of ``length`` tokens that repeat, a row per document: doc_id, from and to (runs of neighbouring starts, uint32 as bytes, to not included), the same of those that are not the first (later_from, later_to), and the longest run.

    Candidates are all windows of the regions or, where ``before`` tells which windows of half the length repeat,
    those in which all of these do. Stored.
    """
    parts, every = partitions(own.sparkSession), before is None

    def windows(batches):
        packer = Packer(parts)
        for b in batches:
            size = 1 << 20
            small, n = _lists(b.column(2))
            done = 0
            cuts = np.cumsum(n)
            while done < b.num_rows:
                stop = max(done + 1, int(np.searchsorted(cuts, (cuts[done - 1] if done else 0) + size, "right")))
                lo = cuts[done - 1] if done else 0
                tokens, first = K.mix(small[lo : cuts[stop - 1]].astype(np.uint64) + np.uint64(1)), np.r_[0, cuts[done:stop] - lo]
                start = K.longs(b.column(1))[done:stop]
                if every:
                    at = np.flatnonzero(K.room(first, len(tokens)) >= length)
                else:
                    a, k = _lists(b.column(3).slice(done, stop - done))
                    z, _ = _lists(b.column(4).slice(done, stop - done))
                    row = np.repeat(np.arange(stop - done), k)
                    # Runs are in the document's numbers; those of other regions of it fall away.
                    a, z = np.maximum(a.astype(np.int64), start[row]) - start[row] + first[row], np.minimum(z.astype(np.int64) - start[row] + first[row], first[row + 1])
                    ok = a < z
                    change = np.zeros(len(tokens) + 1, np.int64)
                    np.add.at(change, a[ok], 1)
                    np.add.at(change, z[ok], -1)
                    at = _candidates(np.cumsum(change)[:-1] > 0, first, length // 2)
                if len(at):
                    row = np.searchsorted(first, at, "right") - 1
                    have, row = np.unique(row, return_inverse=True)
                    yield from packer.add(K.longs(b.column(0))[done:stop][have], row, K.windows(tokens, length)[at], at - first[have[row]] + start[have[row]])
                done = stop
        yield packer.flush()

    def repeated(batches):
        doc, place, later = repeated_entries(*unpack(batches))
        order = np.lexsort((place, doc))
        doc, place, later = doc[order], place[order].astype(np.uint32), later[order]
        ids = np.unique(doc)
        if len(ids):
            edge = np.r_[ids, ids[-1] + 1]
            yield pa.RecordBatch.from_arrays([pa.array(ids), binaries(place, np.searchsorted(doc, edge)), binaries(place[later], np.searchsorted(doc[later], edge))], names=["doc_id", "starts", "later"])

    def runs(batches):
        for b in batches:
            columns, most = [], np.zeros(b.num_rows, np.int64)
            for i in (1, 2):
                lists = b.column(i).to_pylist()
                n = np.array([sum(len(x) for x in one) // 4 for one in lists], np.int64)
                start = np.frombuffer(b"".join(x for one in lists for x in one), np.uint32).astype(np.int64)
                row, a, z = K.union(np.repeat(np.arange(b.num_rows), n), start, start + 1)
                if i == 1:
                    np.maximum.at(most, row, z - a)
                cuts = np.searchsorted(row, np.arange(b.num_rows + 1))
                columns += [binaries(a.astype(np.uint32), cuts), binaries(z.astype(np.uint32), cuts)]
            yield pa.RecordBatch.from_arrays([b.column(0), *columns, pa.array(most)], names=["doc_id", "from", "to", "later_from", "later_to", "most"])

    asked = own.select("doc_id", "start", "tokens")
    if before is not None:
        asked = asked.where(F.length("tokens") >= 4 * length).hint("merge").join(before.where(F.col("most") > length // 2).select("doc_id", "from", "to"), "doc_id")
    pieces = by_part(asked.mapInArrow(windows, PACKED), parts).mapInArrow(repeated, "doc_id bigint, starts binary, later binary")
    each = pieces.groupBy("doc_id").agg(F.collect_list("starts").alias("starts"), F.collect_list("later").alias("later"))
    return stored(each.mapInArrow(runs, "doc_id bigint, `from` binary, `to` binary, later_from binary, later_to binary, most bigint"), "level")


def levels(docs: DataFrame, base: int = BASE) -> list[tuple[int, DataFrame]]:
    """Length and repeated windows of every level from twice ``base`` on, until none is left."""
    own = regions(docs, base)
    out = [(2 * base, level(own, None, 2 * base))]
    while not out[-1][1].where(F.col("most") > out[-1][0]).isEmpty():
        length = 2 * out[-1][0]
        out.append((length, level(own, out[-1][1], length)))
    return out


def spans(found: DataFrame, length: int) -> DataFrame:
    """doc_id, and as arrays of structs of token numbers spans (in a window that repeats) and extra (in one that is not the first)."""

    def merge(batches):
        for b in batches:
            out = []
            for i in (1, 3):
                a, n = _lists(b.column(i))
                z, _ = _lists(b.column(i + 1))
                row, s, e = K.union(np.repeat(np.arange(b.num_rows), n), a.astype(np.int64), z.astype(np.int64) - 1 + length)
                cuts = np.searchsorted(row, np.arange(b.num_rows + 1)).astype(np.int32)
                out.append(pa.ListArray.from_arrays(pa.array(cuts), pa.StructArray.from_arrays([pa.array(s), pa.array(e)], names=["from", "to"])))
            yield pa.RecordBatch.from_arrays([b.column(0), *out], names=["doc_id", "spans", "extra"])

    return found.drop("most").mapInArrow(merge, "doc_id bigint, spans array<struct<from: bigint, to: bigint>>, extra array<struct<from: bigint, to: bigint>>")


def substring_dedup(docs: DataFrame, base: int = BASE) -> DataFrame:
    """Passages of at least twice ``base`` tokens that stand in more than one place, one row each.

    Columns: doc_id, from and to (tokens of the lower-cased text, to not included), n_tokens, longest
    (the greatest length, 2, 4, 8.. times base, at which a window in the passage still repeats) and
    extra, the parts of it that are not the first occurrence by (doc_id, position): what drop_repeats
    removes.

    The shortest windows, of ``base`` tokens, are thinned by winnowing with a guarantee (see repeats); from twice the
    length on every window is compared that can repeat. Null and empty texts and those of fewer tokens have no rows,
    nor have rows without doc_id; no rows in, no rows out. A row that repeats whole (same doc_id and text) is one
    document. Other columns are ignored. Whole texts are read, however long; equal passages in any number of
    documents are all found, and among equal ones the lowest (doc_id, position) is the first.
    """
    found = levels(docs, base)
    each = spans(found[0][1], 2 * base).select("doc_id", F.explode("spans").alias("s"), "extra").select("doc_id", F.col("s.from").alias("from"), F.col("s.to").alias("to"), "extra")

    def heads(batches):
        for b in batches:
            a, n = _lists(b.column(1))
            cuts = np.r_[0, np.cumsum(n)].astype(np.int32)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.ListArray.from_arrays(pa.array(cuts), pa.array(a.astype(np.int64))), b.column(2)], names=["doc_id", "starts", "level"])

    long = None
    for length, own in found[1:]:
        own = own.select("doc_id", "from", F.lit(length).cast("bigint").alias("level"))
        long = own if long is None else long.unionByName(own)
    passage = lambda longest: each.select(
        "doc_id", "from", "to", (F.col("to") - F.col("from")).alias("n_tokens"), longest, F.filter("extra", lambda x: (x["from"] >= F.col("from")) & (x["to"] <= F.col("to"))).alias("extra")
    )
    least = F.lit(2 * base).cast("bigint")
    if long is None:
        return passage(least.alias("longest"))
    top = long.mapInArrow(heads, "doc_id bigint, starts array<bigint>, level bigint").groupBy("doc_id").agg(F.collect_list(F.struct("starts", "level")).alias("levels"))
    inside = F.filter("levels", lambda x: F.exists(x["starts"], lambda s: (s >= F.col("from")) & (s < F.col("to"))))
    each = each.join(top, "doc_id", "left")
    return passage(F.coalesce(F.array_max(F.transform(inside, lambda x: x["level"])), least).alias("longest"))


def drop_repeats(docs: DataFrame, base: int = BASE) -> DataFrame:
    """docs, of every repeated passage but the first occurrence taken out of text. Rows without doc_id and all other columns stay as they are."""
    return cut_spans(docs, spans(level(regions(docs, base), None, 2 * base), 2 * base))
