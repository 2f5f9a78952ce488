"""N-gram Jaccard join by vertical partitioning.

1. Every document's n-grams (48-bit hashes) are dealt to parts by hash, packed. A part counts in how many documents
   each stands; n-grams of one document alone can add to no overlap and go no further, nor do documents without others.
2. By document, the parts' sums give its size n and its shared n-grams s. An overlap of at least t * n needs
   s >= t * n, so most documents end here. The rest order their n-grams by the global order: from rare to frequent
   (by powers of 4 of the documents they stand in), then by hash. Documents of equal sets become one.
3. Two sets of Jaccard t share one of each's first n - ceil(t n) + 1 n-grams of that order, and from the first that
   they share on enough n-grams are left in both. Fragments of the global order find the pairs for which that holds.
   First the frequent n-grams name a few sets to compare with; pairs within a group that this joins need no more
   comparison, and then all pairs between groups are taken. So near copies of one text make a number of pairs in
   proportion to their number, not to its square.
4. These documents' sets are cut at the powers of 4 into segments, one for each fragment of the global order. Each
   fragment counts partial overlaps on its own; a pair that could not reach t even if the other segments agreed wholly
   is dropped there. The partial counts are summed per pair. The pairs that are left link groups.
5. Who wants all links has the sets of each group compared in blocks: every pair that is linked lies in one group.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from arrank.llm import kernels as K
from arrank.llm.common import Packer, by_part, cut, part_of, partitions, texts
from arrank.llm.repeats import binaries, groups

GRAM, THRESHOLD, BITS = 4, 0.5, 48
#: Columns and rows of a fragment that are compared at once.
COLUMNS, ROWS = 4096, 2048
#: An n-gram in more prefixes is a frequent one; sets it is compared with at first, and how often; pairs, and sets of a place, held in a task at once; n-grams of a block.
LONG, HUBS, TURNS, PAIRS, CHUNK, BLOCK = 16, 4, 3, 1 << 22, 2048, 1 << 20
#: Edges whose components one task finds; more take rounds of joins.
EDGES = 1 << 20


def grams(tokens: np.ndarray, first: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Row and hash of every n-gram; a document of fewer tokens, but not none, has one: all of it."""
    size = np.diff(first)
    at = np.flatnonzero(K.room(first, len(tokens)) >= n)
    row, h = np.searchsorted(first, at, "right") - 1, K.windows(tokens, n)[at] if len(at) else np.empty(0, np.uint64)
    for r in np.flatnonzero((size > 0) & (size < n)):
        own = tokens[first[r] : first[r + 1]]
        row, h = np.append(row, r), np.append(h, K.windows(own, len(own)) ^ np.uint64(0xA5A5A5A5A5A5A5A5))
    order = np.argsort(row, kind="stable")
    return row[order], h[order]


def needed(share: float, n: np.ndarray) -> np.ndarray:
    """Least whole number not below share * n."""
    return np.ceil(share * n - 1e-9).astype(np.int64)


def level_of(documents: np.ndarray) -> np.ndarray:
    """Half the bits of a number of documents: the coarse part of the global order, and its fragments."""
    return (np.frexp(documents.astype(np.float64))[1] // 2).astype(np.uint8)


class GramPacker(Packer):
    """As Packer, but a part gets the ids of those documents alone that have a hash there, as differences; and a document's number of different n-grams goes to the part its id names."""

    def flush(self) -> pa.RecordBatch:
        h = np.concatenate(self.hashes) if self.hashes else np.empty(0, np.uint64)
        d = np.concatenate(self.docs).astype(np.int64) if self.hashes else np.empty(0, np.int64)
        ids = np.concatenate(self.ids) if self.ids else np.empty(0, np.int64)
        self.clear()
        by_id = np.argsort(ids, kind="stable")
        turn = np.empty(len(ids), np.int64)
        turn[by_id] = np.arange(len(ids))
        ids, d = ids[by_id], turn[d]
        order = np.lexsort((d, h))
        h, d = h[order], d[order]
        fresh = np.r_[True, (h[1:] != h[:-1]) | (d[1:] != d[:-1])] if len(h) else np.empty(0, bool)
        h, d = h[fresh], d[fresh]
        n = np.bincount(d, minlength=len(ids))
        home = home_of(ids, self.parts)
        at_home = np.argsort(home, kind="stable")
        homes, cuts = np.searchsorted(home[at_home], np.arange(self.parts + 1)), np.searchsorted(part_of(h, self.parts, self.bits), np.arange(self.parts + 1))
        out = []
        for j in range(self.parts):
            a, b, own = cuts[j], cuts[j + 1], at_home[homes[j] : homes[j + 1]]
            if a == b and not len(own):
                continue
            there, number = np.unique(d[a:b], return_inverse=True)
            out.append((j, differences(h[a:b]), differences(ids[there]), K.planes(number, 2), differences(ids[own]), n[own].astype("<i4").tobytes()))
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), _DEALT.types)], schema=_DEALT) if out else pa.RecordBatch.from_pylist([], schema=_DEALT)


_DEALT = pa.schema([("part", pa.int32()), *((k, pa.binary()) for k in ("hashes", "ids", "docs", "own", "sizes"))])


def home_of(ids: np.ndarray, parts: int) -> np.ndarray:
    return (K.mix(ids.astype(np.uint64)) % np.uint64(parts)).astype(np.int64)


def differences(x: np.ndarray) -> bytes:
    """Sorted 64-bit numbers: the first, a width, and the steps in as many bytes."""
    if not len(x):
        return b""
    x = x.view(np.uint64)
    step = np.diff(x)
    width = K.bytes_needed(int(step.max())) if len(step) else 1
    return x[:1].tobytes() + bytes([width]) + K.planes(step, width)


def undone(raw: bytes) -> np.ndarray:
    return np.cumsum(np.r_[np.frombuffer(raw, np.uint64, 1), K.from_planes(raw[9:], raw[8])], dtype=np.uint64) if raw else np.empty(0, np.uint64)


_COUNTED = "part int, ids binary, shared binary, grams binary, often binary, more binary, sizes binary"


def shared_grams(docs: DataFrame, gram: int, threshold: float) -> DataFrame:
    """doc_id, n, grams (48-bit hashes, 6 bytes each, rarest first) and levels (a byte for each) of the documents of which enough n-grams are shared."""
    parts = partitions(docs.sparkSession)

    def split(batches):
        packer = GramPacker(parts, BITS, places=False)
        for rows, buf, offs in K.text_chunks(batches):
            row, h = grams(*K.tokenise(buf, offs), gram)
            yield from packer.add(K.longs(rows.column(0)), row, h, row)
        yield packer.flush()

    def count(batches):
        h, doc, own, sizes = [], [], [], []
        for b in batches:
            for r in b.to_pylist():
                h.append(undone(r["hashes"]))
                doc.append(undone(r["ids"]).view(np.int64)[K.from_planes(r["docs"], 2).astype(np.int64)])
                own.append(undone(r["own"]).view(np.int64))
                sizes.append(np.frombuffer(r["sizes"], "<i4"))
        if not h:
            return
        h, doc = np.concatenate(h), np.concatenate(doc)
        ids, number = np.unique(doc, return_inverse=True)
        del doc
        order = np.argsort(h, kind="stable")
        h, number = h[order], number[order]
        # Within equal hashes, by document, to count a document once.
        at = groups(h)
        size = np.diff(np.r_[at, len(h)])
        many = np.repeat(size > 1, size)
        key = np.lexsort((number[many], h[many]))
        number[many] = number[many][key]
        fresh = np.r_[True, (h[1:] != h[:-1]) | (number[1:] != number[:-1])] if len(h) else np.empty(0, bool)
        # What several rows of one doc_id have in common was counted in the size of each.
        twice = np.bincount(number[~fresh], minlength=len(ids))
        own.append(ids[twice > 0])
        sizes.append(-twice[twice > 0])
        own, sizes = np.concatenate(own), np.concatenate(sizes)
        h, number = h[fresh], number[fresh]
        at = groups(h)
        size = np.diff(np.r_[at, len(h)])
        keep = np.repeat(size > 1, size)
        h, number, often = h[keep], number[keep], level_of(np.repeat(size, size)[keep])
        # Back to the documents, dealt by their id; those without a shared n-gram here have no part in it.
        shared = np.bincount(number, minlength=len(ids))
        home = home_of(ids, parts)
        by_home = np.argsort(home, kind="stable")
        by_home = by_home[shared[by_home] > 0]
        turn = np.empty(len(ids), np.int64)
        turn[by_home] = np.arange(len(by_home))
        order = np.argsort(turn[number], kind="stable")
        h, often, ids, shared, home = h[order], often[order], ids[by_home], shared[by_home], home[by_home]
        cuts, to = np.searchsorted(home, np.arange(parts + 1)), home_of(own, parts)
        gram_cuts = np.r_[0, np.cumsum(shared)][cuts]
        others = np.unique(to)
        out = []
        for j in np.union1d(others, np.unique(home)).tolist():
            a, b = cuts[j], cuts[j + 1]
            mine, also = slice(gram_cuts[j], gram_cuts[j + 1]), np.flatnonzero(to == j) if j in others else []
            out.append((j, differences(ids[a:b]), K.planes(shared[a:b], 4), K.narrow(h[mine], 6), often[mine].tobytes(), own[also].tobytes(), sizes[also].astype("<i4").tobytes()))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int32() if k == 0 else pa.binary()) for k, c in enumerate(zip(*out))], names=["part", "ids", "shared", "grams", "often", "more", "sizes"])

    def regroup(batches):
        ids, shared, h, often, own, sizes = [], [], [], [], [], []
        for b in batches:
            for r in b.to_pylist():
                ids.append(undone(r["ids"]).view(np.int64))
                shared.append(K.from_planes(r["shared"], 4).astype(np.int64))
                h.append(K.widen(r["grams"], 6))
                often.append(np.frombuffer(r["often"], np.uint8))
                own.append(np.frombuffer(r["more"], np.int64))
                sizes.append(np.frombuffer(r["sizes"], "<i4"))
        if not ids:
            return
        there, shared = np.concatenate(ids), np.concatenate(shared)
        ids, number = np.unique(np.concatenate([there, *own]), return_inverse=True)
        n = np.bincount(number[len(there) :], np.concatenate(sizes), minlength=len(ids)).astype(np.int64)
        number = number[: len(there)]
        s = np.bincount(number, shared, minlength=len(ids)).astype(np.int64)
        owner = np.repeat(number, shared)
        h, often = np.concatenate(h), np.concatenate(often)
        good = (s > 0) & (s >= needed(threshold, n))
        live = good[owner]
        owner, h, often = owner[live], h[live], often[live]
        order = np.lexsort((h, often, owner))
        owner, h, often = owner[order], h[order], often[order]
        keep = np.flatnonzero(good)
        cuts = np.searchsorted(owner, np.r_[keep, len(ids)])
        packed = np.ascontiguousarray(h.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6]).ravel()
        # Two sums of mixed hashes stand for the set.
        whole = s[keep] == n[keep]
        sums = [np.add.reduceat(K.mix(h + np.uint64(c)), cuts[:-1]).view(np.int64) if len(keep) else np.empty(0, np.int64) for c in (1, 2)]
        yield pa.RecordBatch.from_arrays([pa.array(ids[keep]), pa.array(n[keep]), binaries(packed, cuts * 6), binaries(often, cuts), pa.array(sums[0]), pa.array(sums[1]), pa.array(whole)], names=["doc_id", "n", "grams", "levels", "f1", "f2", "whole"])

    counted = by_part(texts(docs).mapInArrow(split, ", ".join(f"{f.name} {'int' if f.name == 'part' else 'binary'}" for f in _DEALT)), parts).mapInArrow(count, _COUNTED)
    return by_part(counted, parts).mapInArrow(regroup, "doc_id bigint, n bigint, grams binary, levels binary, f1 bigint, f2 bigint, whole boolean")


def candidates(sets: DataFrame, threshold: float, long: bool, turn: int = 0) -> DataFrame:
    """Pairs (a, b) of sets of different ``root`` that share an n-gram of their prefixes and could reach the threshold.

    long: of n-grams in more than LONG prefixes only, and no more than HUBS for each set (in the next ``turn`` four times
    as many): those that come first in an order of the turn's own. Else all pairs, a < b.
    """
    parts, hubs = partitions(sets.sparkSession), HUBS << 2 * turn

    def prefixes(batches):
        for b in batches:
            doc, n, root = (K.longs(b.column(k)) for k in range(3))
            raw = b.column(3).to_pylist()
            s = np.array([len(x) // 6 for x in raw], np.int64)
            # The unshared come first in the order; what is left of the prefix are shared ones.
            take = np.clip(n - needed(threshold, n) + 1 - (n - s), 0, s)
            h = K.widen(b"".join(x[: 6 * k] for x, k in zip(raw, take)), 6)
            rare = np.frombuffer(b"".join(x[:k] for x, k in zip(b.column(4).to_pylist(), take)), np.uint8)
            row = np.repeat(np.arange(len(doc)), take)
            rest = np.repeat(s, take) - (np.arange(len(row)) - np.repeat(np.cumsum(take) - take, take))
            # A fragment is a level and a range of hashes; fragments are dealt to the parts in turn.
            part = (part_of(h, parts, BITS) + rare * 7) % parts
            order = np.lexsort((h, part))
            h, row, rest, part = h[order], row[order], rest[order], part[order]
            g = groups(part)
            out = []
            for i, j in zip(g, np.r_[g[1:], len(h)]):
                own, at = np.unique(row[i:j], return_inverse=True)
                out.append((int(part[i]), K.narrow(h[i:j], 6), K.narrow(at, 4), K.narrow(rest[i:j], 4), doc[own].tobytes(), n[own].tobytes(), root[own].tobytes()))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), _PREFIX.types)], schema=_PREFIX)

    def meet(batches):
        h, row, rest, sets, known = [], [], [], [], 0
        for b in batches:
            for r in b.to_pylist():
                h.append(K.widen(r["grams"], 6))
                row.append(K.widen(r["rows"], 4).astype(np.int64) + known)
                rest.append(K.widen(r["rest"], 4).astype(np.int64))
                sets.append([np.frombuffer(r[k], np.int64) for k in ("docs", "sizes", "roots")])
                known += len(sets[-1][0])
        if not h:
            return
        h, row, rest = np.concatenate(h), np.concatenate(row), np.concatenate(rest)
        ids, size, root = (np.concatenate(x) for x in zip(*sets))
        # Sets that came in several rows have one number.
        rank, once, own = np.unique(K.mix(ids.view(np.uint64) + np.uint64(turn)).view(np.int64) if long else ids, return_index=True, return_inverse=True)
        number, ids, size, root = own[row], ids[once], size[once], root[once]
        order = np.lexsort((number, h))
        number, rest = number[order], rest[order]
        at = groups(h[order])
        count = np.diff(np.r_[at, len(order)])
        live = (count > (LONG if long else 1)) & (np.minimum.reduceat(root[number], at) < np.maximum.reduceat(root[number], at))
        at, count, start = at[live], count[live], np.repeat(live, count)
        if not len(at):
            return
        # N-grams that stand in the same sets make the same pairs: the first of them in the global order will do, as it leaves the most behind it in each.
        digest = np.add.reduceat(K.mix(number[start].astype(np.uint64) + np.uint64(1)), np.cumsum(count) - count)
        first = np.argsort(-rest[at], kind="stable")
        _, once = np.unique(np.column_stack([digest, count.astype(np.uint64)])[first], axis=0, return_index=True)
        at, count = at[first[once]], count[first[once]]
        held, total = [], 0

        def fold(most: int):
            nonlocal held, total
            held = [np.unique(np.concatenate(held))] if held else []
            total = sum(len(x) for x in held)
            if total > most:
                for i in range(0, total, 1 << 18):
                    code = held[0][i : i + (1 << 18)]
                    yield pa.RecordBatch.from_arrays([pa.array(ids[code // len(ids)]), pa.array(ids[code % len(ids)]), pa.array(rank[code // len(ids)])], names=["a", "b", "rank"])
                held, total = [], 0

        def take(x, y, rest_x, rest_y):
            """Where the first common n-gram stands, no more can be common than what is left in either from there on."""
            nonlocal total
            fit = np.flatnonzero((root[x] != root[y]) & (np.minimum(rest_x, rest_y) >= needed(threshold / (1 + threshold), size[x] + size[y])))
            x, y = x[fit], y[fit]
            held.append(np.minimum(x, y) * len(ids) + np.maximum(x, y))
            total += len(fit)
            if total > PAIRS:
                yield from fold(PAIRS // 2)

        # N-grams of as many sets together; beyond some, each set outside the largest root's with those before it.
        for c in np.unique(count).tolist():
            own = at[count == c]
            if c <= 64 or long:
                i, j = np.triu_indices(c, 1) if not long else (np.repeat(np.arange(hubs), c), np.tile(np.arange(c), hubs))
                i, j = i[i < j], j[i < j]
                for k in range(0, len(own), max(1, (1 << 20) // len(i))):
                    place = own[k : k + max(1, (1 << 20) // len(i)), None] + np.arange(c)
                    m, r = number[place], rest[place]
                    yield from take(m[:, i].ravel(), m[:, j].ravel(), r[:, i].ravel(), r[:, j].ravel())
            else:
                for k in own:
                    m, r = number[k : k + c], rest[k : k + c]
                    _, which, many = np.unique(root[m], return_inverse=True, return_counts=True)
                    order = np.lexsort((which, -many[which]))
                    m, r = m[order], r[order]
                    step = max(1, (1 << 18) // c)
                    for u in range(int(many.max()), c, step):
                        i, j = np.nonzero(np.arange(u, min(c, u + step))[:, None] > np.arange(c))
                        yield from take(m[u + i], m[j], r[u + i], r[j])
        yield from fold(0)

    rows = sets.select("doc_id", "n", "root", "grams", "levels")
    met = by_part(rows.mapInArrow(prefixes, "part int, grams binary, rows binary, rest binary, docs binary, sizes binary, roots binary"), parts).mapInArrow(meet, "a bigint, b bigint, rank bigint").distinct()
    if long:
        # Lists of n-grams differ in their first sets; a set keeps the first of all.
        met = met.withColumn("k", F.row_number().over(Window.partitionBy("b").orderBy("rank"))).where(F.col("k") <= hubs)
    return met.select("a", "b")



_PREFIX = pa.schema([("part", pa.int32()), *((k, pa.binary()) for k in ("grams", "rows", "rest", "docs", "sizes", "roots"))])


def verified(pairs: DataFrame, sets: DataFrame, threshold: float, long: bool) -> DataFrame:
    """Those of the pairs whose Jaccard reaches the threshold, and maybe others that do (not if ``long``). Overlaps are counted a fragment of the global order at a time and summed per pair."""
    parts = partitions(sets.sparkSession)
    # Pairs are compared where the lowest partner of their first set says, so that a group of copies meets in one place; CHUNK sets at a time meet all that lead a pair there.
    # The few sets that many are compared with at first have a place each: together they would make all pairs.
    lowest = pairs.select(F.col("b").alias("a"), F.col("a").alias("low")).groupBy("a").agg(F.min("low").alias("low"))
    placed = cut(pairs.hint("merge").join(lowest, "a", "left").select(F.coalesce("low", "a").alias("place"), "a", "b") if not long else pairs.select(F.col("a").alias("place"), "a", "b"))
    others = placed.select("place", F.col("b").alias("doc_id")).distinct()
    chunks = others.groupBy("place").agg(F.ceil(F.count("*") / CHUNK).cast("int").alias("chunks"))
    leads = placed.select("place", F.col("a").alias("doc_id")).distinct().hint("merge").join(chunks, "place").select("place", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk"), "doc_id", F.lit(True).alias("leads"))
    others = others.hint("merge").join(chunks, "place").select("place", F.pmod(F.xxhash64("doc_id"), "chunks").cast("int").alias("chunk"), "doc_id", F.lit(False).alias("leads"))
    rows = leads.unionByName(others).hint("merge").join(sets, "doc_id").select("place", "chunk", "doc_id", "leads", "root", "n", "grams", "levels")

    def segments(batches):
        for b in batches:
            raw, rare = b.column(6).to_pylist(), [np.frombuffer(x, np.uint8) for x in b.column(7).to_pylist()]
            out = []
            for place, chunk, doc, leads, root, n, g, r in zip(*(c.to_pylist() for c in b.columns[:6]), raw, rare):
                cuts = np.r_[groups(r), len(r)].tolist()
                out += [(place, chunk, int(r[i]), doc, leads, root, n, len(r), g[6 * i : 6 * j]) for i, j in zip(cuts, cuts[1:])]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), _SEGMENT.types)], schema=_SEGMENT)

    def compare(batches):
        for t in runs(batches, 3):
            doc, root, n, s = (t.column(k).to_numpy() for k in ("doc_id", "root", "n", "s"))
            raw, head = t.column("grams").to_pylist(), t.column("leads").to_numpy()
            left, right = np.flatnonzero(head), np.flatnonzero(~head)
            if not len(left) or not len(right):
                continue
            have = np.array([len(x) // 6 for x in raw])
            for x, y, part in overlaps([K.widen(raw[k], 6) for k in left], [K.widen(raw[k], 6) for k in right]):
                x, y = left[x], right[y]
                rest = np.minimum(s[x] - have[x], s[y] - have[y])
                # An overlap o of Jaccard t is at least t / (1 + t) of both sizes together.
                good = (long | (doc[x] < doc[y])) & (root[x] != root[y]) & (part + rest >= needed(threshold / (1 + threshold), n[x] + n[y]))
                if good.any():
                    x, y = x[good], y[good]
                    yield pa.RecordBatch.from_arrays([pa.array(doc[x]), pa.array(doc[y]), pa.array(n[x] + n[y]), pa.array(part[good])], names=["a", "b", "both", "part"])

    at = ["place", "chunk", "level"]
    counted = rows.mapInArrow(segments, "place bigint, chunk int, level int, doc_id bigint, leads boolean, root bigint, n bigint, s bigint, grams binary").repartition(parts, *at).sortWithinPartitions(*at).mapInArrow(compare, "a bigint, b bigint, both bigint, part bigint")
    summed = counted.groupBy("a", "b", "both").agg(F.sum("part").alias("overlap"))
    return summed.where(F.col("overlap") >= F.ceil(threshold * (F.col("both") - F.col("overlap")) - 1e-9)).select("a", "b")


_SEGMENT = pa.schema([("place", pa.int64()), ("chunk", pa.int32()), ("level", pa.int32()), ("doc_id", pa.int64()), ("leads", pa.bool_()), ("root", pa.int64()), ("n", pa.int64()), ("s", pa.int64()), ("grams", pa.binary())])


def runs(batches, keys: int):
    """Tables of the rows that agree in the first ``keys`` columns, of batches sorted by them; one at a time is held."""
    held, last = [], None
    for b in batches:
        if not b.num_rows:
            continue
        key = [b.column(k).to_numpy() for k in range(keys)]
        cuts = np.flatnonzero(np.r_[True, np.any([k[1:] != k[:-1] for k in key], axis=0), True])
        for i, j in zip(cuts, cuts[1:]):
            own = tuple(k[i] for k in key)
            if held and own != last:
                yield pa.Table.from_batches(held)
                held = []
            held.append(b.slice(i, j - i))
            last = own
    if held:
        yield pa.Table.from_batches(held)


def linked_sets(docs: DataFrame, gram: int = GRAM, threshold: float = THRESHOLD) -> tuple[DataFrame, DataFrame]:
    """sets (doc_id, n, grams, levels, root), each named by its lowest doc_id, with the lowest id it is linked to by any way, and members (doc_id, rep, n) of the sets that could match any.

    Pairs within a group that is known already need no comparison. So the pairs of frequent n-grams are compared with
    a few sets first, which joins large groups of near copies, again with others while many of them link, and then
    all pairs that are left between groups.
    """
    kept = shared_grams(docs, gram, threshold)
    # A set that holds an unshared n-gram is no other document's.
    same = Window.partitionBy("n", "f1", "f2", F.when(F.col("whole"), F.lit(-1)).otherwise(F.col("doc_id")))
    kept = cut(kept.withColumn("rep", F.min("doc_id").over(same)).select("doc_id", "n", "rep", "grams", "levels"))
    members, sets = kept.select("doc_id", "n", "rep"), kept.where("doc_id = rep").select("doc_id", "n", "grams", "levels")
    root = sets.select("doc_id", F.col("doc_id").alias("root"))
    turn, long = 0, True
    while True:
        own = sets.hint("merge").join(root, "doc_id")
        pairs = cut(candidates(own, threshold, long, turn))
        links = cut(verified(pairs, own, threshold, long))
        n = links.count()
        if n:
            edges = links.unionByName(root.where("root <> doc_id").select(F.col("root").alias("a"), F.col("doc_id").alias("b")))
            found = components(edges).select("doc_id", F.col("root").alias("found"))
            root = cut(root.hint("merge").join(found, "doc_id", "left").select("doc_id", F.coalesce("found", "root").alias("root")))
        if not long:
            break
        turn += 1
        long = turn < TURNS and 64 * n > pairs.count()
    return sets.hint("merge").join(root, "doc_id"), members


def compared(sets: DataFrame, threshold: float, visit, schema: str) -> DataFrame:
    """What ``visit`` makes of all linked pairs: (sets as a table, x, y, overlap) to a record batch. Linked sets have one root, so the sets of a root are compared with each other, a block of BLOCK n-grams with a block at a time."""
    parts = partitions(sets.sparkSession)
    light = cut(sets.select("doc_id", "n", "root", F.octet_length("grams").alias("bytes")))
    many = light.groupBy("root").agg(F.count("*").alias("c")).where("c > 1").select("root")
    # A row counts as 512 n-grams besides its own, so a block has no more than BLOCK / 512 of them.
    so_far = F.sum(F.col("bytes") / 6 + 512).over(Window.partitionBy("root").orderBy("n", "doc_id").rowsBetween(Window.unboundedPreceding, 0))
    dealt = light.hint("merge").join(many, "root", "left_semi").select("doc_id", "root", "n", F.floor(so_far / BLOCK).cast("int").alias("block"))
    span = dealt.groupBy("root", "block").agg(F.min("n").alias("lo"), F.max("n").alias("hi"))
    one, two = span.select("root", F.col("block").alias("i"), F.col("hi")), span.select("root", F.col("block").alias("j"), F.col("lo"))
    met = one.hint("merge").join(two, "root").where((F.col("i") <= F.col("j")) & (F.col("hi") >= threshold * F.col("lo") - 1e-9)).select("root", "i", "j")
    met = met.select("root", "i", "j", F.explode(F.array_distinct(F.array("i", "j"))).alias("block"))
    rows = dealt.select("doc_id", "root", "block").hint("merge").join(met, ["root", "block"]).select("root", "i", "j", "block", "doc_id").hint("merge").join(sets.drop("root"), "doc_id").select("root", "i", "j", "block", "doc_id", *[c for c in sets.columns if c not in ("doc_id", "root", "levels")])

    def compare(batches):
        for t in runs(batches, 3):
            grams, n, block = [K.widen(x, 6) for x in t.column("grams").to_pylist()], t.column("n").to_numpy(), t.column("block").to_numpy()
            left = np.flatnonzero(block == t.column("i")[0].as_py())
            right = np.flatnonzero(block != t.column("i")[0].as_py())
            two = t.column("i")[0] != t.column("j")[0]
            for x, y, part in overlaps([grams[k] for k in left], [grams[k] for k in right] if two else None, block=ROWS // 2):
                x, y = left[x], (right if two else left)[y]
                good = part >= needed(threshold, n[x] + n[y] - part)
                if good.any():
                    yield visit(t, x[good], y[good], part[good])

    at = ["root", "i", "j"]
    return rows.repartition(parts, *at).sortWithinPartitions(*at).mapInArrow(compare, schema)


def overlaps(sets: list[np.ndarray], others: list[np.ndarray] | None = None, columns: int = COLUMNS, block: int = ROWS):
    """x, y and the number of common n-grams of the sets x and the others y, or of the sets x < y, for all that have any; in blocks."""
    alone = others is None
    if len(sets) < 1 + alone or not alone and not len(others):
        return
    if len(sets) == 1 + alone and (alone or len(others) == 1):
        n = len(np.intersect1d(sets[0], sets[1] if alone else others[0], assume_unique=True))
        if n:
            yield np.array([0]), np.array([int(alone)]), np.array([n])
        return
    first = len(sets)
    if not alone:
        sets = [*sets, *others]
    row = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    _, column = np.unique(np.concatenate(sets), return_inverse=True)
    # What stands in one set alone is common to none.
    often = np.bincount(column)
    use = often > 1
    if not use.any():
        return
    row, column = row[use[column]], (np.cumsum(use) - 1)[column[use[column]]]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    last = int(column[-1]) + 1
    cuts = np.searchsorted(column, np.arange(0, last + columns, columns))

    def dense(c, k, end):
        i, j = cuts[c], cuts[c + 1]
        own = (row[i:j] >= k) & (row[i:j] < min(end, k + block))
        m = np.zeros((min(block, end - k), min(columns, last - c * columns)), np.float32)
        m[row[i:j][own] - k, column[i:j][own] - c * columns] = 1
        return m

    for p in range(0, first, block):
        for q in range(p, first, block) if alone else range(first, len(sets), block):
            total = 0
            for c in range(len(cuts) - 1):
                left = dense(c, p, first)
                total = total + left @ (left if p == q else dense(c, q, len(sets))).T
            if p == q:
                total = np.triu(total, 1)
            x, y = np.nonzero(total)
            yield x + p, y + q - (0 if alone else first), total[x, y].astype(np.int64)


def jaccard_join(docs: DataFrame, gram: int = GRAM, threshold: float = THRESHOLD) -> DataFrame:
    """Every pair of documents, doc_a < doc_b, whose sets of ``gram``-token n-grams have Jaccard ``threshold`` or more; with overlap and jaccard.

    A document of fewer tokens than ``gram`` has one n-gram, all of it; one without tokens (null and
    empty texts) has none and no pair; no rows, no pairs. Whole texts are read, however long. Rows without doc_id are left out; rows of one doc_id are one
    document, whose n-grams are those of all its rows. Other columns are ignored. No pair is left out,
    however many copies a text has. Hashes of 48 bits: two given documents of a thousand n-grams share
    a false one with a chance below 1e-8.
    """
    sets, members = linked_sets(docs, gram, threshold)

    def visit(t, x, y, part):
        doc, n = t.column("doc_id").to_numpy(), t.column("n").to_numpy()
        return pa.RecordBatch.from_arrays([pa.array(doc[x]), pa.array(doc[y]), pa.array(part), pa.array(n[x] + n[y] - part)], names=["a", "b", "overlap", "all"])

    pairs = compared(sets, threshold, visit, "a bigint, b bigint, overlap bigint, all bigint")
    one, two = (members.select(F.col("rep").alias(k), F.col("doc_id").alias(f"doc_{k}")) for k in "ab")
    # Both sides of each join grow with the input: the same plan at every size.
    across = pairs.hint("merge").join(one, "a").hint("merge").join(two, "b").select("doc_a", "doc_b", "overlap", "all")
    many = members.hint("merge").join(members.groupBy("rep").agg(F.count("*").alias("c")).where("c > 1").select("rep"), "rep", "left_semi")
    within = many.select("rep", F.col("doc_id").alias("doc_a"), "n").hint("merge").join(many.select("rep", F.col("doc_id").alias("doc_b")), "rep").where("doc_a < doc_b").select("doc_a", "doc_b", F.col("n").alias("overlap"), F.col("n").alias("all"))
    return across.unionByName(within).select(F.least("doc_a", "doc_b").alias("doc_a"), F.greatest("doc_a", "doc_b").alias("doc_b"), "overlap", (F.col("overlap") / F.col("all")).alias("jaccard"))


def roots_of(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ids on edges (a, b), sorted, and the lowest that each is linked to by any way."""
    ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    root, x, y = np.arange(len(ids)), at[: len(a)], at[len(a) :]
    while len(x):
        # A root goes under the lowest root that an edge joins it to, and all below it follow.
        x, y = root[x], root[y]
        apart = x != y
        x, y = x[apart], y[apart]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]
    return ids, ids[root]


def components(edges: DataFrame) -> DataFrame:
    """doc_id and root (the lowest id it is linked to by any way) of every document on an edge (a, b).

    Up to EDGES edges meet in one task: rounds of joins are dozens of small jobs, whose plans, threads and broadcast
    tables fill the driver. Beyond, labels spread and jump, a few rounds of joins.
    """
    if edges.count() <= EDGES:

        def label(batches):
            rows = [b for b in batches if b.num_rows]
            if rows:
                a, b = (np.concatenate([K.longs(r.column(k)) for r in rows]) for k in range(2))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in roots_of(a, b)], names=["doc_id", "root"])

        return cut(edges.select(F.col("a").cast("bigint"), F.col("b").cast("bigint")).repartition(1).mapInArrow(label, "doc_id bigint, root bigint"))
    both = cut(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    label = cut(both.groupBy(F.col("a").alias("doc_id")).agg(F.least(F.min("b"), F.min("a")).alias("root")))
    while True:
        seen = both.join(label.select(F.col("doc_id").alias("b"), "root"), "b").groupBy(F.col("a").alias("doc_id")).agg(F.min("root").alias("near"))
        lower = label.join(seen, "doc_id").select("doc_id", F.least("root", "near").alias("new"), F.col("root").alias("old"))
        # And the label of the label, which halves the way.
        jump = lower.join(label.select(F.col("doc_id").alias("new"), F.col("root").alias("far")), "new").select("doc_id", F.least("new", "far").alias("root"), "old")
        label = cut(jump)
        if label.where("root <> old").isEmpty():
            return label.select("doc_id", "root")
        label = label.select("doc_id", "root")


def near_classes(docs: DataFrame, gram: int = GRAM, threshold: float = THRESHOLD) -> DataFrame:
    """A row for every doc_id: class_id, the lowest doc_id it is linked to by any way (its own, if none), and n_links, to how many documents it has a link of its own.

    Links are the pairs of ``jaccard_join``, none left out: copies count each, near copies by their exact Jaccard. A
    text without tokens (null and empty ones) is alone in its class. Rows without doc_id are left out; rows of one
    doc_id are one document. No rows, no classes. Rows are as many as documents, however large a class is.
    """
    sets, members = linked_sets(docs, gram, threshold)
    sizes = members.groupBy("rep").agg(F.count("*").alias("c"))
    weighed = sets.hint("merge").join(sizes.withColumnRenamed("rep", "doc_id"), "doc_id")

    def visit(t, x, y, part):
        c = t.column("c").to_numpy()
        links = np.bincount(x, c[y], t.num_rows) + np.bincount(y, c[x], t.num_rows)
        own = np.flatnonzero(links)
        return pa.RecordBatch.from_arrays([pa.array(t.column("doc_id").to_numpy()[own]), pa.array(links[own].astype(np.int64))], names=["rep", "links"])

    links = compared(weighed, threshold, visit, "rep bigint, links bigint").groupBy("rep").agg(F.sum("links").alias("links"))
    each = weighed.select(F.col("doc_id").alias("rep"), "root", "c").hint("merge").join(links, "rep", "left").select("rep", "root", (F.col("c") - 1 + F.coalesce("links", F.lit(0))).alias("links"))
    known = members.select("doc_id", "rep").hint("merge").join(each, "rep").select("doc_id", "root", "links")
    every = texts(docs).select("doc_id").distinct()
    return every.hint("merge").join(known, "doc_id", "left").select("doc_id", F.coalesce("root", "doc_id").alias("class_id"), F.coalesce("links", F.lit(0)).cast("bigint").alias("n_links"))


def one_of_each(docs: DataFrame, gram: int = GRAM, threshold: float = THRESHOLD) -> DataFrame:
    """docs but for all documents of a group of near duplicates save the one of lowest doc_id; groups are linked by pairs of the join."""
    from arrank.llm.common import without

    sets, members = linked_sets(docs, gram, threshold)
    root = sets.select(F.col("doc_id").alias("rep"), "root")
    return without(docs, members.hint("merge").join(root, "rep").where("doc_id <> root").select("doc_id"))


def jaccard_sql(gram: int = GRAM, threshold: float = THRESHOLD) -> str:
    """The same over DuckDB's ``documents``, without any filter: all shared n-grams are joined."""
    return f"""
    WITH words AS (
        SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '[a-z0-9\\x{{80}}-\\x{{10FFFF}}]+') AS w FROM documents WHERE doc_id IS NOT NULL
    ), grams AS (
        SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= {gram} THEN list_transform(range(1, len(w) - {gram} + 2), lambda i: array_to_string(w[i : i + {gram - 1}], ' '))
                                            WHEN len(w) > 0 THEN ['= ' || array_to_string(w, ' ')] ELSE [] END) AS g FROM words
    ), sizes AS (SELECT doc_id, count(*) AS n FROM grams GROUP BY doc_id),
    common AS (
        SELECT x.doc_id AS doc_a, y.doc_id AS doc_b, count(*) AS overlap FROM grams x JOIN grams y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY ALL
    )
    SELECT doc_a, doc_b, overlap, overlap / (p.n + q.n - overlap) AS jaccard
    FROM common JOIN sizes p ON p.doc_id = doc_a JOIN sizes q ON q.doc_id = doc_b
    WHERE overlap >= ceil({threshold} * (p.n + q.n - overlap) - 1e-9)
    """


def near_classes_sql(gram: int = GRAM, threshold: float = THRESHOLD) -> str:
    """Classes and numbers of links over DuckDB's ``documents``, from all pairs."""
    return f"""
    WITH RECURSIVE pairs AS MATERIALIZED ({jaccard_sql(gram, threshold)}),
    links AS MATERIALIZED (SELECT doc_a AS a, doc_b AS b FROM pairs UNION ALL SELECT doc_b, doc_a FROM pairs),
    ids AS (SELECT DISTINCT doc_id FROM documents WHERE doc_id IS NOT NULL),
    reach AS (SELECT doc_id AS a, doc_id AS b FROM ids UNION SELECT r.a, l.b FROM reach r JOIN links l ON l.a = r.b),
    class AS (SELECT a AS doc_id, min(b) AS class_id FROM reach GROUP BY a),
    number AS (SELECT a AS doc_id, count(*) AS n FROM links GROUP BY a)
    SELECT doc_id, class_id, coalesce(n, 0)::BIGINT AS n_links FROM class LEFT JOIN number USING (doc_id)
    """
