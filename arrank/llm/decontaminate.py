"""Benchmark decontamination with a distributed positional inverted index of the training tokens.

The index is split by document: each block of training documents keeps, for every term in it, the
sorted positions, and is stored as a row of a Parquet table. So storing needs no shuffle, and a test set
(small, broadcast) is looked up in every block. Phrases start from the list of their rarest term, by
its count in all of the training text, and are intersected with the lists of their other terms,
shifted by the terms' offsets, from rare to frequent.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.llm import kernels as K
from arrank.llm.common import stored, texts
from arrank.llm.repeats import groups

PHRASE, SLOP, BLOCK = 10, 2, 1 << 20
#: A test set is collected and broadcast up to this many bytes of text, and taken in slices of about that beyond. A byte
#: of text makes about 8 bytes of phrases (a token of 5 bytes starts one of 10 4-byte numbers), some 100 MB while they are made.
TEST_SLICE = 1 << 20

INDEX = "terms binary, counts binary, positions binary, ids binary, firsts binary"


def build_index(docs: DataFrame, block: int = BLOCK) -> DataFrame:
    """Stored postings, a row per block: sorted term hashes, their counts, positions in the block (uint32) term by term, doc_ids and their first positions."""

    def postings(batches):
        held, ids, firsts, n = [], [], [], 0

        def flush():
            nonlocal held, ids, firsts, n
            t = np.concatenate(held)
            order = np.argsort(t, kind="stable").astype(np.uint32)
            t = t[order]
            at = groups(t)
            row = [t[at].tobytes(), np.diff(np.r_[at, len(t)]).astype(np.uint32).tobytes(), order.tobytes(), np.concatenate(ids).tobytes(), np.concatenate(firsts).astype(np.int64).tobytes()]
            held, ids, firsts, n = [], [], [], 0
            return pa.RecordBatch.from_arrays([pa.array([c], pa.binary()) for c in row], names=["terms", "counts", "positions", "ids", "firsts"])

        for rows, buf, offs in K.text_chunks(batches):
            tokens, first = K.tokenise(buf, offs)
            held.append(tokens)
            ids.append(K.longs(rows.column(0)))
            firsts.append(first[:-1] + n)
            n += len(tokens)
            if n >= block:
                yield flush()
        if n:
            yield flush()

    return stored(texts(docs).mapInArrow(postings, INDEX), "postings")


@dataclass
class Phrases:
    """All phrases of the test set: for each its item, and its terms (numbers into ``terms``), one row a phrase."""

    terms: np.ndarray  # sorted hashes
    item: np.ndarray
    term: np.ndarray  # phrases x PHRASE, -1 beyond a short item's end


def phrases(benchmark: DataFrame, length: int) -> Iterator[Phrases]:
    """Every ``length``-token window of every item; an item with fewer tokens is one phrase, an empty one none."""
    rows = benchmark.where(F.col("item_id").isNotNull()).select(F.col("item_id").cast("bigint").alias("item_id"), F.lower(F.coalesce(F.col("text").cast("string"), F.lit(""))).alias("text")).distinct()
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-size // TEST_SLICE))
    for i in range(n):
        found = _phrases_of(rows.where(F.pmod(F.xxhash64("item_id"), F.lit(n)) == i).toArrow(), length)
        if found:
            yield found


def _phrases_of(items: pa.Table, length: int) -> Phrases | None:
    held = []
    for part, buf, offs in K.text_chunks(items.to_batches()):
        tokens, first = K.tokenise(buf, offs)
        tokens = np.maximum(tokens, np.uint64(1))
        size, ids = np.diff(first), K.longs(part.column(0))
        count = np.where(size >= length, size - length + 1, np.minimum(size, 1))
        row = np.repeat(np.arange(len(size)), count)
        start = first[row] + K.ranges(count)
        at = start[:, None] + np.arange(length)
        inside = at < first[row + 1][:, None]
        w = np.where(inside, np.append(tokens, np.uint64(0))[np.where(inside, at, len(tokens))], np.uint64(0))
        distinct = np.unique(np.column_stack([ids[row].view(np.uint64), w]), axis=0) if len(w) else np.empty((0, length + 1), np.uint64)
        held.append((np.ascontiguousarray(distinct[:, 0]).view(np.int64), np.ascontiguousarray(distinct[:, 1:])))
    if not held:
        return None
    ids, terms = np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])
    known, number = np.unique(terms, return_inverse=True)
    return Phrases(known[known != 0], ids, np.where(terms == 0, -1, number.reshape(terms.shape) - int(len(known) > 0 and known[0] == 0)).astype(np.int32))


def _load(row: dict) -> tuple:
    return np.frombuffer(row["terms"], np.uint64), np.frombuffer(row["counts"], np.uint32).astype(np.int64), np.frombuffer(row["positions"], np.uint32), np.frombuffer(row["ids"], np.int64), np.frombuffer(row["firsts"], np.int64)


def term_counts(index: DataFrame, terms: np.ndarray) -> np.ndarray:
    """How often each test term stands in all training text; reads the terms and counts of the index only."""
    shared = index.sparkSession.sparkContext.broadcast(terms)

    def count(batches):
        known, total = shared.value, np.zeros(len(shared.value), np.int64)
        for b in batches:
            for t, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                t, c = np.frombuffer(t, np.uint64), np.frombuffer(c, np.uint32)
                at = np.minimum(np.searchsorted(t, known), len(t) - 1)
                total += np.where(t[at] == known, c[at], 0)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["term", "n"])

    out = np.zeros(len(terms), np.int64)
    got = index.select("terms", "counts").mapInArrow(count, "term bigint, n bigint").groupBy("term").agg(F.sum("n").alias("n")).toArrow()
    out[got["term"].to_numpy()] = got["n"].to_numpy()
    return out


def _repeats_a_term(term: np.ndarray) -> np.ndarray:
    ordered = np.sort(term, axis=1)
    return ((ordered[:, 1:] == ordered[:, :-1]) & (ordered[:, 1:] >= 0)).any(1)


def _one_each(term: np.ndarray, start: int, slop: int, lists: np.ndarray, span: int, first: int, end: int) -> bool:
    """Whether each term of a phrase has a position of its own within ``slop`` of its place: the lowest free one, from left to right, which is the best deal as all ranges are of one length."""
    used: dict[int, int] = {}
    for off in np.flatnonzero(term >= 0):
        t, aim = int(term[off]), int(start + off)
        low = max(aim - slop, int(first), used.get(t, -1) + 1, 0)
        j = int(np.searchsorted(lists, t * span + low))
        high = min(aim + slop, int(end) - 1)
        if j == len(lists) or lists[j] > t * span + high:
            return False
        used[t] = int(lists[j] - t * span)
    return True


def search(block: tuple, wanted: Phrases, order: np.ndarray, slop: int) -> tuple[np.ndarray, ...]:
    """Doc_id, item, position and kind (0 exact, 1 near) of each match in a block. order: each phrase's offsets from the rarest term on."""
    terms, counts, positions, ids, firsts = block
    at = np.minimum(np.searchsorted(terms, wanted.terms), max(0, len(terms) - 1))
    there = terms[at] == wanted.terms if len(terms) else np.zeros(len(wanted.terms), bool)
    begin = np.cumsum(counts) - counts
    # The lists of the test terms, in one sorted array of (term, position).
    count = np.where(there, counts[at], 0)
    source = np.repeat(begin[at], count) + K.ranges(count)
    span = np.int64(positions.max() if len(positions) else 0) + 4 * wanted.term.shape[1] + 4 * slop + 1
    lists = np.repeat(np.arange(len(count)), count) * span + positions[source].astype(np.int64)
    begin = np.cumsum(count) - count
    rows = np.arange(len(wanted.item))
    size = (wanted.term >= 0).sum(1)
    complete = (np.append(there, True)[wanted.term]).all(1)
    rows = rows[complete]
    rare = order[rows, 0]
    term = wanted.term[rows, rare]
    row = np.repeat(rows, count[term])
    where = positions[source][np.repeat(begin[term], count[term]) + K.ranges(count[term])].astype(np.int64)
    start = where - np.repeat(rare, count[term])
    bound = np.append(firsts, (positions.max() + 1) if len(positions) else 0)
    doc = np.searchsorted(bound, where, "right") - 1
    exact, near = np.ones(len(row), bool), np.ones(len(row), bool)
    for k in range(1, wanted.term.shape[1]):
        live = np.flatnonzero(near & (k < size[row]))
        if not len(live):
            continue
        off = order[row[live], k]
        t = wanted.term[row[live], off]
        aim = start[live] + off
        low = np.maximum(aim - slop, bound[doc[live]])
        high = np.minimum(aim + slop, bound[doc[live] + 1] - 1)
        j = np.searchsorted(lists, t * span + np.maximum(low, 0))
        got = np.append(lists, np.iinfo(np.int64).max)[j]
        near[live] = got <= t * span + high
        ok = np.flatnonzero(exact[live] & near[live])
        aim_ok = (aim[ok] >= low[ok]) & (aim[ok] <= high[ok])
        key = t[ok] * span + np.maximum(aim[ok], 0)
        hit = np.append(lists, -1)[np.minimum(np.searchsorted(lists, key), len(lists))] == key
        exact[live[ok]] = hit & aim_ok
        exact[live[np.flatnonzero(~near[live])]] = False
    # A token may stand for one term only. Terms that differ have different tokens; where a phrase repeats one, they are dealt out.
    twice = np.zeros(len(wanted.item), bool)
    twice[rows] = _repeats_a_term(wanted.term[rows])
    for i in np.flatnonzero(near & ~exact & twice[row]):
        near[i] = _one_each(wanted.term[row[i]], start[i], slop, lists, span, bound[doc[i]], bound[doc[i] + 1])
    # A phrase must lie in its document whole; an exact one does if its first and last terms do.
    hit = np.flatnonzero(near)
    return ids[doc[hit]], wanted.item[row[hit]], start[hit] - bound[doc[hit]], np.where(exact[hit], 0, 1)


def matches(docs: DataFrame, benchmark: DataFrame, phrase: int = PHRASE, slop: int = SLOP) -> DataFrame:
    """doc_id, item_id, kind ('exact', 'near'), n_matches and first_token of every pair of a training document and a test item that match.

    exact: ``phrase`` tokens of the item in a row stand so in the document. near: each of them stands
    within ``slop`` tokens of where it would, seen from the rarest, on a token of its own; of terms equally rare the
    first in the phrase counts as the rarest. A pair is reported once for each kind that holds; exact matches are not
    counted as near. An item of fewer tokens is matched as a whole.

    Null and empty texts, of documents or items, match nothing, and with no documents or no items nothing matches; rows
    without doc_id or item_id are left out; a training row that repeats counts each time in n_matches; an item that
    repeats, once. Other columns are ignored. All tokens of all documents are indexed, however long.
    """
    spark = docs.sparkSession
    index = build_index(docs)
    out = None
    for wanted in phrases(benchmark, phrase):
        frequency = np.append(term_counts(index, wanted.terms), np.iinfo(np.int64).max)  # beyond the end: last
        order = np.argsort(frequency[wanted.term], axis=1, kind="stable").astype(np.int8 if phrase < 128 else np.int32)
        shared = spark.sparkContext.broadcast((wanted, order))

        def look(batches):
            own, first_of = shared.value
            for b in batches:
                for row in b.to_pylist():
                    doc, item, start, kind = search(_load(row), own, first_of, slop)
                    yield pa.RecordBatch.from_arrays([pa.array(doc), pa.array(item), pa.array(start), pa.array(kind)], names=["doc_id", "item_id", "start", "kind"])

        found = index.mapInArrow(look, "doc_id bigint, item_id bigint, start bigint, kind bigint")
        out = found if out is None else out.unionByName(found)
    if out is None:
        out = spark.createDataFrame([], "doc_id bigint, item_id bigint, start bigint, kind bigint")
    return out.groupBy("doc_id", "item_id", F.when(F.col("kind") == 0, "exact").otherwise("near").alias("kind")).agg(F.count("*").alias("n_matches"), F.min("start").alias("first_token"))
