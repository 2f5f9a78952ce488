"""The numpy kernels against plain Python."""

import random
import re

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st

from arrank.llm import kernels as K
from arrank.llm import packing, run_index
from arrank.llm.common import Packer, unpack

TOKEN = re.compile(r"[a-zA-Z0-9\x80-\U0010ffff]+")


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(alphabet="ab Z9.é中\n\t-", max_size=90), max_size=6))
def test_tokens_are_the_regular_expressions(texts):
    buf, offs = K.utf8(pa.array(texts, pa.string()))
    hashes, first = K.tokenise(buf, offs)
    want = [TOKEN.findall(t) for t in texts]
    assert list(np.diff(first)) == [len(w) for w in want]
    for w, h in zip([x for w in want for x in w], hashes):
        assert K.hash_one(w) == h


def test_token_hashes_tell_long_tokens_apart():
    words = [c * n for c in "ab" for n in (1, 7, 8, 9, 16, 63, 64, 65, 200)]
    assert len({K.hash_one(w) for w in words}) == len(words)


def test_text_chunks_keep_every_row_and_long_documents_whole():
    texts = ["x " * 50, "", "y " * 5000, "z"] * 3
    batch = pa.RecordBatch.from_arrays([pa.array(range(12)), pa.array(texts)], names=["doc_id", "text"])
    got = []
    for rows, buf, offs in K.text_chunks([batch], size=1000):
        got += [buf[a:b].tobytes().decode() for a, b in zip(offs[:-1], offs[1:])]
    assert got == texts


@settings(max_examples=100, deadline=None)
@given(st.lists(st.lists(st.integers(1, 3), max_size=30), min_size=1, max_size=5))
def test_equal_windows_choose_equal_anchors(docs):
    short, length = 3, 7
    tokens = K.mix(np.array([x for d in docs for x in d], np.uint64))
    first = np.r_[0, np.cumsum([len(d) for d in docs])]
    at, h = K.anchors(tokens, first, short, length)
    chosen = set(at.tolist())
    seen = {}
    for d, f in zip(docs, first):
        for i in range(len(d) - length + 1):
            inside = {p - (f + i) for p in chosen if f + i <= p <= f + i + length - short}
            assert inside
            hashes = {int(h[list(at).index(f + i + p)]) for p in inside}
            key = tuple(d[i : i + length])
            if key in seen:
                assert seen[key] & hashes
            seen.setdefault(key, hashes)


def test_packed_rows_round_trip():
    rng = random.Random(1)
    for bits in (64, 48):
        packer, want, batches = Packer(7, bits, size=50), set(), []
        for _ in range(9):
            ids = np.array([rng.randrange(-5, 1 << 40) for _ in range(4)])
            row = np.array(sorted(rng.randrange(4) for _ in range(20)))
            h = np.array([rng.getrandbits(64) for _ in range(20)], np.uint64)
            p = np.arange(20)
            batches += packer.add(ids, row, h, p)
            want |= {(int(x) >> (64 - bits), int(ids[r]), int(q)) for x, r, q in zip(h, row, p)}
        batches.append(packer.flush())
        assert set(zip(*(c.tolist() for c in unpack(batches)))) == want


def test_union_of_intervals():
    rng = random.Random(2)
    for _ in range(100):
        items = [(rng.randrange(3), a := rng.randrange(20), a + rng.randrange(1, 6)) for _ in range(rng.randrange(9))]
        got = K.union(*(np.array(c, np.int64) for c in (zip(*items) if items else ([], [], []))))
        cover = lambda rows: {(d, i) for d, a, b in rows for i in range(a, b)}
        assert cover(zip(*got)) == cover(items)
        assert all(d != e or b < c for (d, _, b), (e, c, _) in zip(list(zip(*got)), list(zip(*got))[1:]))


def test_suffix_array_and_run_samples():
    rng = np.random.default_rng(0)
    for _ in range(100):
        t = np.r_[rng.integers(0, 3, rng.integers(1, 50)), 3]
        index, (sa, _) = run_index.RunIndex.build(t), run_index.suffix_array(t)
        assert list(sa) == sorted(range(len(t)), key=lambda i: list(t[i:]))
        above, below = (np.concatenate(c) for c in list(zip(*index.stream(11)))[1:3])

        def common(a, b):
            k = 0
            while max(a, b) + k < len(t) and t[a + k] == t[b + k]:
                k += 1
            return k

        for i, p in enumerate(sa):
            assert above[p] == (common(p, sa[i - 1]) if i else 0)
            assert below[p] == (common(p, sa[i + 1]) if i + 1 < len(sa) else 0)


def test_run_index_is_small_on_copies():
    text = np.r_[np.tile(np.random.default_rng(3).integers(0, 500, 300), 20), 501]
    index = run_index.RunIndex.build(text)
    assert len(index.symbols) < len(text) / 10


def test_local_search_raises_the_squares_and_empties_bins():
    rng = np.random.default_rng(1)
    for n in (1, 5, 60, 300):
        sizes = rng.integers(1, 90, n)
        start = np.arange(n)  # each item alone
        bins, steps = packing.local_search(sizes, start, 100)
        fill = np.bincount(bins, sizes)
        assert fill.max() <= 100 and (fill**2).sum() >= (sizes**2).sum()
        assert bins.max() + 1 <= n and (n == 1 or steps)
        # No step is left: every exchange of the three kinds was tried by brute force.
        assert not _improvable(sizes, bins, 100) or n > 60


def _improvable(sizes, bins, cap):
    fill = np.bincount(bins, sizes).astype(int)
    groups = [np.flatnonzero(bins == b) for b in range(len(fill))]
    for a in range(len(fill)):
        for b in range(len(fill)):
            if a == b or fill[a] == cap or fill[b] == cap:
                continue
            mine = [(s,) for s in sizes[groups[a]]] + [(x, y) for i, x in enumerate(sizes[groups[a]]) for y in sizes[groups[a]][i + 1 :]]
            theirs = [()] + [(s,) for s in sizes[groups[b]]] + [(x, y) for i, x in enumerate(sizes[groups[b]]) for y in sizes[groups[b]][i + 1 :]]
            for g in mine:
                for t in theirs:
                    if len(g) + len(t) > 3 or (len(g) == 2 and len(t) != 1):
                        continue
                    d = int(sum(g) - sum(t))
                    if d > 0 and fill[b] + d <= cap and fill[b] + d > fill[a]:
                        return True
    return False
