"""Suffix-array dedup on a run-length index.

The text around the repeated short windows (see repeats) is dealt by the short window's hash, so that
all places that could match meet in one task; by nature these texts repeat each other. Each task builds
the Burrows-Wheeler transform of its texts and keeps it as runs with the suffix-array values at both ends
of each. Matching statistics are streamed from those samples alone, in text order: between two run heads
the neighbour above moves on with the position and the match shrinks by one token a step, and so it goes
below for run ends. Windows that match are marked, and hang on each other in chains of neighbours.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from arrank.llm import kernels as K
from arrank.llm.common import by_part, part_of, partitions
from arrank.llm.repeats import SPANS, binaries, cut_spans, gather_spans, groups, places_of, with_anchors

LENGTH, SHORT = 50, 12


def suffix_array(t: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Suffix array and its inverse of a sequence of small non-negative ints; the end counts as lowest. Prefix doubling; suffixes told apart once are not sorted again."""
    n = len(t)
    top = int(t.max()) + 2 if n else 1
    bits = top.bit_length()
    first = max(1, min(4, 62 // bits))
    key = np.zeros(n, np.int64)
    for k in range(first):
        key <<= bits
        key[: max(0, n - k)] += t[k:] + 1
    sa = np.argsort(key, kind="stable")
    ordered = key[sa]
    new = np.r_[True, ordered[1:] != ordered[:-1]] if n else np.empty(0, bool)
    head = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    rank = np.empty(n, np.int64)
    rank[sa] = head
    h = first
    while True:
        alone = new & np.r_[new[1:], True] if n else new
        slots = np.flatnonzero(~alone)
        if not len(slots):
            break
        open_ = sa[slots]
        ahead = np.full(len(open_), -1, np.int64)
        ok = open_ + h < n
        ahead[ok] = rank[open_[ok] + h]
        own = rank[open_]
        order = np.argsort(own * (n + 1) + ahead + 1, kind="stable")
        sa[slots] = open_[order]
        own, ahead = own[order], ahead[order]
        split = np.r_[True, (own[1:] != own[:-1]) | (ahead[1:] != ahead[:-1])]
        new[slots] = split
        head = np.maximum.accumulate(np.where(split, slots, 0))
        rank[sa[slots]] = head
        h *= 2
    return sa, rank


@dataclass
class RunIndex:
    """Run-compressed transform of a text: the symbols of the runs, where they start, and the text positions of run heads and ends. No suffix array is kept."""

    text: np.ndarray
    symbols: np.ndarray
    starts: np.ndarray
    heads: np.ndarray
    ends: np.ndarray

    @staticmethod
    def build(text: np.ndarray) -> "RunIndex":
        sa, _ = suffix_array(text)
        bwt = text[sa - 1]  # of the whole text, the last symbol
        starts = groups(bwt)
        ends = np.r_[starts[1:], len(bwt)] - 1
        return RunIndex(text, bwt[starts], starts, sa[starts], sa[ends])

    def common(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Length of the common prefix of the suffixes at a and b."""
        out = np.zeros(len(a), np.int64)
        live = np.arange(len(a))
        n = len(self.text)
        k = 0
        while len(live):
            ok = np.maximum(a[live], b[live]) + k < n
            live = live[ok]
            live = live[self.text[a[live] + k] == self.text[b[live] + k]]
            out[live] += 1
            k += 1
        return out

    def count(self, pattern: np.ndarray) -> int:
        """How often a pattern stands in the text: backward search, a step a symbol, on the runs alone."""
        size = np.diff(np.r_[self.starts, len(self.text)])
        order = np.argsort(self.symbols, kind="stable")
        symbol, before = self.symbols[order], np.r_[0, np.cumsum(size[order])]
        lo, hi = 0, len(self.text)
        for c in pattern[::-1]:
            first, last = np.searchsorted(symbol, c), np.searchsorted(symbol, c, "right")
            runs = order[first:last]
            ends = []
            for at in (lo, hi):
                # Symbols c above a row: whole runs, and the part of the one that the row is in.
                k = int(np.searchsorted(self.starts[runs], at)) - 1
                ends.append(before[first] if k < 0 else before[first + k] + min(at - self.starts[runs[k]], size[runs[k]]))
            lo, hi = ends
            if lo >= hi:
                return 0
        return int(hi - lo)

    def stream(self, block: int = 1 << 16):
        """Matching statistics of the text with itself, own place excepted, in text order and some at a time: positions, the match with the suffix next above and next below, and where the one above begins.

        Between two samples, the neighbour moves on by one with the position and the match shrinks by one; so only
        the runs' samples are compared.
        """
        n, ways = len(self.text), []
        for at, other in ((self.heads, np.r_[-1, self.ends[:-1]]), (self.ends, np.r_[self.heads[1:], -1])):
            value = np.zeros(len(at), np.int64)
            real = other >= 0
            value[real] = self.common(at[real], other[real])
            order = np.argsort(at)
            ways.append((at[order], other[order], value[order]))
        for first in range(0, n, block):
            p = np.arange(first, min(first + block, n))
            out = []
            for where, other, value in ways:
                # A position before the first sample is matched by none of them; its match is 0 as the first suffix is sampled.
                near = np.searchsorted(where, p, "right") - 1
                gone = p - where[near]
                out.append((np.where(near >= 0, np.maximum(value[near] - gone, 0), 0), other[near] + gone))
            yield p, out[0][0], out[1][0], out[0][1]


def _window_ids(tokens: np.ndarray, size: np.ndarray, short: int) -> tuple[np.ndarray, np.ndarray]:
    """32-bit id of the ``short`` tokens from each position, and whether they lie in one context."""
    cuts = np.r_[0, np.cumsum(size)]
    w = (K.windows(K.mix(tokens.astype(np.uint64) + np.uint64(1)), short) >> np.uint64(32)).astype(np.uint32)
    return w, K.room(cuts, len(tokens))[: len(w)] >= short


def trimmed(contexts: list[tuple], length: int, short: int):
    """The parts of contexts (documents, starts, sizes, tokens) in which a window of ``length`` can repeat: those all of whose short windows do.

    Returns document, start, size and body of each part, and the different bodies. Contexts are gone through twice, a few
    at a time, and a body is held once however many documents have it: what a passage in a hundred thousand documents
    brings along at its sides is never held all at once.
    """
    seen = [w[ok] for _, _, size, tokens in contexts for w, ok in [_window_ids(tokens, size, short)]]
    every = np.concatenate(seen) if seen else np.empty(0, np.uint32)
    del seen
    every.sort()
    often = np.unique(every[1:][every[1:] == every[:-1]])
    del every
    parts, bodies, number = [], [], {}
    for doc, start, size, tokens in contexts:
        w, ok = _window_ids(tokens, size, short)
        if not len(w) or not len(often):
            continue
        ok &= often[np.minimum(np.searchsorted(often, w), len(often) - 1)] == w
        edge = np.diff(np.r_[0, ok.astype(np.int8), 0])
        lo, hi = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        long = hi - lo >= length - short + 1
        lo, n = lo[long], (hi - lo)[long] + short - 1
        if not len(lo):
            continue
        cuts = np.r_[0, np.cumsum(size)]
        own = np.searchsorted(cuts, lo, "right") - 1
        at = np.repeat(lo, n) + K.ranges(n)
        up, _ = K._power_table(int(n.max()))
        digest = np.add.reduceat(K.mix(tokens[at].astype(np.uint64) + np.uint64(1)) * up[K.ranges(n)], np.cumsum(n) - n) + n.astype(np.uint64)
        known, first, back = np.unique(digest, return_index=True, return_inverse=True)
        ids = np.empty(len(known), np.int64)
        for k, (d, f) in enumerate(zip(known.tolist(), first)):
            if d not in number:
                number[d] = len(bodies)
                bodies.append(tokens[lo[f] : lo[f] + n[f]].copy())
            ids[k] = number[d]
        parts.append((doc[own], start[own] + lo - cuts[own], n, ids[back]))
    return [np.concatenate(c) for c in zip(*parts)] if parts else [np.empty(0, np.int64)] * 4, bodies


def match_segments(contexts: list[tuple], length: int, short: int):
    """Intervals (doc, from, to) of tokens within a ``length``-token window that also stands elsewhere, and those of windows that are not the first.

    Contexts of one document must not overlap, but for repeated rows, whose contexts are the same.
    """
    (doc, start, size, member_of), bodies = trimmed(contexts, length, short)
    if not len(doc):
        return ((np.empty(0, np.int64),) * 3,) * 2
    # Same document, start and body twice: a row that repeats. In order of document and start.
    _, once = np.unique(np.column_stack([doc, start, member_of]), axis=0, return_index=True)
    doc, start, size, member_of = doc[once], start[once], size[once], member_of[once]
    # Each body is indexed once; its first member leads.
    _, unique = np.unique(member_of, return_index=True)
    times = np.bincount(member_of)
    u_size = size[unique]
    _, dense = np.unique(np.concatenate(bodies), return_inverse=True)
    del bodies
    # Each segment ends in a sign of its own, so that no match goes beyond it.
    text = np.empty(len(dense) + len(unique), np.int64)
    base = np.cumsum(u_size + 1) - (u_size + 1)
    where = np.repeat(base, u_size) + K.ranges(u_size)
    text[where] = dense
    text[base + u_size] = int(dense.max()) + 1 + np.arange(len(unique))
    index = RunIndex.build(text)
    segment = np.repeat(np.arange(len(unique)), u_size + 1)
    offset = np.arange(len(text)) - base[segment]
    fits = offset + length <= u_size[segment]
    repeated, found = fits & (times[segment] > 1), []
    for p, above, below, up in index.stream():
        hit = np.flatnonzero(fits[p] & (np.maximum(above, below) >= length))
        repeated[p[hit]] = True
        found.append((p[hit], np.where(above[hit] >= length, up[hit], p[hit])))
    at, link = (np.concatenate(c) for c in zip(*found))
    # Equal windows hang together, each on the one next above in order; the first of them by document and position stays.
    link = np.searchsorted(at, link)
    while (link != (far := link[link])).any():
        link = far
    ids = np.unique(doc)
    key = (np.searchsorted(ids, doc[unique])[segment[at]] << 32) + start[unique][segment[at]] + offset[at]
    lowest = np.full(len(at), np.iinfo(np.int64).max)
    np.minimum.at(lowest, link, key)
    is_first = np.ones(len(text), bool)
    is_first[at] = lowest[link] == key

    def runs(mask):
        edge = np.diff(np.r_[0, mask.astype(np.int8), 0])
        a, b = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        return segment[a], offset[a], offset[b - 1] + length

    def expand(found, members, of):
        """The intervals of each unique segment, for all of its members."""
        seg, a, b = found
        order = np.argsort(of, kind="stable")
        lo = np.searchsorted(of[order], seg)
        count = np.searchsorted(of[order], seg, "right") - lo
        m = members[order][np.repeat(lo, count) + K.ranges(count)]
        return doc[m], start[m] + np.repeat(a, count), start[m] + np.repeat(b, count)

    everyone = np.arange(len(doc))
    leads = np.zeros(len(doc), bool)
    leads[unique] = True
    every = expand(runs(repeated), everyone, member_of)
    later = [expand(runs(repeated), everyone[~leads], member_of[~leads]), expand(runs(repeated & ~is_first), unique, member_of[unique])]
    return K.union(*every), K.union(*(np.concatenate(c) for c in zip(*later)))


_CONTEXT = pa.schema([("part", pa.int32()), ("ids", pa.binary()), ("starts", pa.binary()), ("sizes", pa.binary()), ("tokens", pa.binary())])


def long_matches(docs: DataFrame, length: int = LENGTH, short: int = SHORT) -> DataFrame:
    """doc_id, spans (tokens in a window of ``length`` that repeats) and extra (those of windows that are not the first), a row per document that has any."""
    # A task holds several arrays of its part's tokens: small parts keep it small.
    parts = 4 * partitions(docs.sparkSession)

    def contexts(batches):
        for rows, buf, offs in K.text_chunks(batches):
            tokens, first = K.tokenise(buf, offs)
            at = np.unique(places_of(rows, first))
            if not len(at):
                continue
            ids = K.longs(rows.column(0))
            row = np.searchsorted(first, at, "right") - 1
            part = part_of(K.mix(K.windows(tokens, short)[at]), parts)
            a, b = np.maximum(at - (length - short), first[row]), np.minimum(at + length, first[row + 1])
            # What one part gets of a document goes as one context where it overlaps: a text that repeats
            # one word chooses every position, and would send each token once for every window it is in.
            key, a, b = K.union(part.astype(np.int64) * len(ids) + row, a, b)
            part, row = key // len(ids), key % len(ids)
            small = (tokens >> np.uint64(32)).astype(np.uint32)
            out = []
            for i, j in zip(g := groups(part), np.r_[g[1:], len(part)]):
                n = b[i:j] - a[i:j]
                source = np.repeat(a[i:j], n) + K.ranges(n)
                out.append((int(part[i]), ids[row[i:j]].tobytes(), (a[i:j] - first[row[i:j]]).astype(np.uint32).tobytes(), n.astype(np.uint32).tobytes(), small[source].tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), _CONTEXT.types)], schema=_CONTEXT)

    def match(batches):
        raw = [[b.column(i).to_pylist() for i in range(1, 5)] for b in batches]
        contexts = [tuple(np.frombuffer(x, t) for x, t in zip(row, (np.int64, np.uint32, np.uint32, np.uint32))) for cols in raw for row in zip(*cols)]
        every, later = match_segments([(d, s.astype(np.int64), n.astype(np.int64), t) for d, s, n, t in contexts], length, short)
        ids = np.unique(every[0])
        if len(ids):
            edge = np.r_[ids, ids[-1] + 1]
            own, extra = np.searchsorted(every[0], edge), np.searchsorted(later[0], edge)
            u = lambda x: x.astype(np.uint32)
            yield pa.RecordBatch.from_arrays([pa.array(ids), binaries(u(every[1]), own), binaries(u(every[2]), own), binaries(u(later[1]), extra), binaries(u(later[2]), extra)], names=["doc_id", "starts", "ends", "extra_starts", "extra_ends"])

    schema = "part int, ids binary, starts binary, sizes binary, tokens binary"
    return gather_spans(by_part(with_anchors(docs, short, length).mapInArrow(contexts, schema), parts).mapInArrow(match, SPANS))


def run_index_dedup(docs: DataFrame, length: int = LENGTH, short: int = SHORT) -> DataFrame:
    """Passages of at least ``length`` tokens that stand in more than one place, one row each.

    Columns: doc_id, from and to (tokens of the lower-cased text, to not included), n_tokens and extra,
    the parts that are not the first occurrence by (doc_id, position): what drop_matches removes.

    Null and empty texts and those of fewer tokens have no rows, nor have rows without doc_id. A row
    that repeats whole (same doc_id and text) is one document. Other columns are ignored; no rows in, no rows out. Whole
    texts are read, however long; equal passages in any number of documents are all found, and among equal ones the
    lowest (doc_id, position) is the first.
    """
    from pyspark.sql import functions as F

    each = long_matches(docs, length, short).select("doc_id", F.explode("spans").alias("s"), "extra").select("doc_id", F.col("s.from").alias("from"), F.col("s.to").alias("to"), "extra")
    return each.select("doc_id", "from", "to", (F.col("to") - F.col("from")).alias("n_tokens"), F.filter("extra", lambda x: (x["from"] >= F.col("from")) & (x["to"] <= F.col("to"))).alias("extra"))


def drop_matches(docs: DataFrame, length: int = LENGTH, short: int = SHORT) -> DataFrame:
    """docs, of every long match but the first occurrence taken out of text."""
    return cut_spans(docs, long_matches(docs, length, short))
