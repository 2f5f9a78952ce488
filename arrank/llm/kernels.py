"""Columnar text kernels: Arrow string batches in, numpy arrays out.

Everything here works on the raw UTF-8 buffer of an Arrow column, so a batch of
thousands of documents is tokenised and hashed by a few dozen numpy calls and no
Python object is made per token.

A *token* is a maximal run of ASCII letters, digits and bytes above 127 (so an
accented word is one token); everything else separates. Callers lower the text in
the JVM first where case must not matter. Tokens never cross documents.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash

U64 = np.uint64
#: Bytes of text handled at once; one longer document is handled alone, whole.
CHUNK_BYTES = 4 << 20

_WORD = np.zeros(256, dtype=bool)
_WORD[128:] = True
for _a, _b in (("0", "9"), ("a", "z"), ("A", "Z")):
    _WORD[ord(_a) : ord(_b) + 1] = True
_TAIL = np.array([0] + [(1 << (8 * n)) - 1 for n in range(1, 9)], dtype=U64)
_STEP = 0x9E3779B97F4A7C15
_STEP_BACK = pow(_STEP, -1, 1 << 64)


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets (one more than rows) of a string column without nulls."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string())
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    buf = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return buf[offs[0] : offs[-1]], offs - offs[0]


def longs(column: pa.Array) -> np.ndarray:
    return column.to_numpy(zero_copy_only=False).astype(np.int64, copy=False)


def text_chunks(batches: Iterable[pa.RecordBatch], text: str = "text", size: int = CHUNK_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Slices of the batches holding about ``size`` bytes of text each, with their bytes and offsets."""
    for batch in batches:
        buf, offs = utf8(batch.column(batch.schema.get_field_index(text)))
        i, rows = 0, len(offs) - 1
        while i < rows:
            j = min(rows, max(i + 1, int(np.searchsorted(offs, offs[i] + size, "right")) - 1))
            yield batch.slice(i, j - i), buf[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
            i = j


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def spans(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Token starts, token ends and, per document, the index of its first token (one more than documents)."""
    word = _WORD[buf]
    edge = np.zeros(len(buf) + 1, dtype=bool)
    edge[offs] = True
    before = np.zeros_like(word)
    before[1:] = word[:-1]
    start = np.flatnonzero(word & (~before | edge[:-1]))
    after = np.zeros_like(word)
    after[:-1] = word[1:]
    end = np.flatnonzero(word & (~after | edge[1:])) + 1
    return start, end, np.searchsorted(start, offs)


def token_hashes(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of each token, eight bytes a step; tokens beyond 64 bytes are hashed one by one."""
    padded = np.zeros(len(buf) + 8, np.uint8)
    padded[: len(buf)] = buf
    loads = np.ndarray((len(buf) + 1,), "<u8", padded, 0, (1,))
    size = end - start
    h = mix((loads[start] & _TAIL[np.minimum(size, 8)]) + size.astype(U64) * U64(_STEP))
    done = 8
    rest = np.flatnonzero(size > done)
    while len(rest) and done < 64:
        left = size[rest] - done
        h[rest] = mix(h[rest] * U64(_STEP) + (loads[start[rest] + done] & _TAIL[np.minimum(left, 8)]))
        done += 8
        rest = rest[left > 8]
    for i in rest:
        h[i] = xxhash.xxh3_64_intdigest(buf[start[i] : end[i]].tobytes())
    return h


def prefix_hashes(buf: np.ndarray, start: np.ndarray, end: np.ndarray, size: int) -> np.ndarray:
    """Hash of the first ``size`` (at most 8) bytes of each token."""
    padded = np.zeros(len(buf) + 8, np.uint8)
    padded[: len(buf)] = buf
    loads = np.ndarray((len(buf) + 1,), "<u8", padded, 0, (1,))
    return mix((loads[start] & _TAIL[np.minimum(end - start, size)]) ^ U64(0x5851F42D4C957F2D))


def hash_one(token: str) -> int:
    buf = np.frombuffer(token.encode(), np.uint8)
    return int(token_hashes(buf, np.array([0]), np.array([len(buf)]))[0])


def tokenise(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes and each document's first token."""
    start, end, first = spans(buf, offs)
    return token_hashes(buf, start, end), first


_powers: dict[str, np.ndarray] = {}


def _power_table(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers.get("up", ())) < n:
        size = max(n, 1 << 18)
        for name, base in (("up", _STEP), ("down", _STEP_BACK)):
            table = np.full(size, base, U64)
            table[0] = 1
            _powers[name] = np.cumprod(table)
    return _powers["up"][:n], _powers["down"][:n]


def windows(tokens: np.ndarray, length: int) -> np.ndarray:
    """Hash of the ``length`` tokens from each position; positions too near the end are left out."""
    n = len(tokens) - length + 1
    if n <= 0:
        return np.empty(0, U64)
    up, down = _power_table(len(tokens))
    total = np.zeros(len(tokens) + 1, U64)
    np.cumsum(tokens * up, out=total[1:])
    return mix((total[length:] - total[:-length]) * down[:n])


def room(first: np.ndarray, n: int) -> np.ndarray:
    """For each token, how many tokens its document has from there on."""
    per = np.diff(first)
    return np.repeat(first[1:], per) - np.arange(n)


def owner(first: np.ndarray) -> np.ndarray:
    """For each token, the row of its document."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each run of ``width`` neighbours, by doubling."""
    span = 1
    while span * 2 <= width:
        x = np.minimum(x[:-span], x[span:])
        span *= 2
    return np.minimum(x[: len(x) - (width - span)], x[width - span :]) if width > span else x


def anchors(tokens: np.ndarray, first: np.ndarray, short: int, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions and hashes of the ``short``-token windows that lie lowest, by hash, within some ``length``-token window.

    The choice depends on the tokens of the long window alone. So two equal passages of at
    least ``length`` tokens, wherever they stand, choose a common short window.
    """
    n = len(tokens) - length + 1
    if n <= 0:
        return np.empty(0, np.int64), np.empty(0, U64)
    base = windows(tokens, short)
    # The place goes into the lowest bits, as many as the chunk needs, so that the least of a window names one.
    bits = max(28, len(base).bit_length())
    ranked = (base >> U64(bits) << U64(bits)) | np.arange(len(base), dtype=U64)
    least = sliding_least(ranked, length - short + 1)[:n]
    chosen = np.zeros(len(base), bool)
    chosen[(least[room(first, len(tokens))[:n] >= length] & U64((1 << bits) - 1)).astype(np.int64)] = True
    at = np.flatnonzero(chosen)
    # Hashes that were chosen for being low are hashed again, to be spread evenly over partitions.
    return at, mix(base[at])


def narrow(x: np.ndarray, width: int) -> bytes:
    """The lowest ``width`` bytes of each unsigned number."""
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]).tobytes()


def widen(raw: bytes, width: int) -> np.ndarray:
    part = np.frombuffer(raw, np.uint8).reshape(-1, width)
    full = np.zeros((len(part), 8), np.uint8)
    full[:, :width] = part
    return full.view("<u8").ravel()


def planes(x: np.ndarray, width: int) -> bytes:
    """As narrow, but all lowest bytes first, then all second: where high bytes are zero they compress to nothing."""
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes()


def from_planes(raw: bytes, width: int) -> np.ndarray:
    part = np.frombuffer(raw, np.uint8).reshape(width, -1)
    full = np.zeros((part.shape[1], 8), np.uint8)
    full[:, :width] = part.T
    return full.view("<u8").ravel()


def bytes_needed(most: int) -> int:
    return max(1, (int(most).bit_length() + 7) // 8)


def ranges(count: np.ndarray) -> np.ndarray:
    """0..c-1 for each c of count, one after the other."""
    end = np.cumsum(count)
    return np.arange(end[-1] if len(end) else 0) - np.repeat(end - count, count)


def union(doc: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Union of half-open intervals per document; touching intervals are joined."""
    if not len(doc):
        return doc, start, end
    order = np.lexsort((start, doc))
    doc, start, end = doc[order], start[order], end[order]
    # Shift documents apart so that one running maximum serves them all.
    row = np.cumsum(np.r_[0, doc[1:] != doc[:-1]])
    step = int(end.max()) + 1
    far = np.maximum.accumulate(end + row * step)
    fresh = np.r_[True, (start + row * step)[1:] > far[:-1]]
    at = np.flatnonzero(fresh)
    last = np.r_[at[1:], len(doc)] - 1
    return doc[at], start[at], far[last] - row[last] * step
