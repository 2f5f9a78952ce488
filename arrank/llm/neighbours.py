"""Quality classifier: labelled neighbours in a latent-semantic space vote, weighted by cosine."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.llm import kernels as K
from arrank.llm.common import texts
from arrank.llm.labelled import labelled_sample

#: Buckets that terms are hashed into; words share them only where a corpus has more (``n_terms`` of fit_space).
TERMS = 1 << 16
#: The last buckets are kept for terms about a text's form (share of distinct words, of capitals, of other signs, mean word length), those before them for the signs between words.
FORM, GAPS = 64, 1024


def terms(buf: np.ndarray, offs: np.ndarray, n_terms: int = TERMS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, bucket and count of each term of each document: words, what stands between words, and form."""
    rows = len(offs) - 1
    start, end, first = K.spans(buf, offs)
    own, n = K.owner(first), np.diff(first)
    word = (K.token_hashes(buf, start, end) % np.uint64(n_terms - GAPS - FORM)).astype(np.int64)
    # The signs from each word to the next of its document, as one term of another region.
    inner = np.flatnonzero(own[1:] == own[:-1]) if len(own) else np.empty(0, np.int64)
    gap = n_terms - FORM - GAPS + (K.token_hashes(buf, end[inner], start[inner + 1]) % np.uint64(GAPS)).astype(np.int64)
    key, count = np.unique(np.r_[own * n_terms + word, own[inner] * n_terms + gap], return_counts=True)
    row, bucket = key // n_terms, key % n_terms
    size = np.maximum(np.diff(offs), 1)
    capital = np.add.reduceat(np.r_[(buf >= 65) & (buf <= 90), False].astype(np.int64), np.minimum(offs[:-1], len(buf))) * (np.diff(offs) > 0)
    in_words = np.bincount(own, end - start, minlength=rows)
    distinct = np.bincount(row[bucket < n_terms - FORM - GAPS], minlength=rows)
    shares = [distinct / np.maximum(n, 1), capital / size, 1 - in_words / size, np.minimum(in_words / np.maximum(n, 1), 31) / 31]
    level = np.column_stack([np.minimum((s * 16).astype(np.int64), 15) + 16 * k for k, s in enumerate(shares)])
    form_row = np.repeat(np.arange(rows), 4)
    return np.r_[row, form_row], np.r_[bucket, (n_terms - FORM + level).ravel()], np.r_[count, np.repeat(np.maximum(1, n // 8), 4)]


@dataclass
class Space:
    idf: np.ndarray
    projection: np.ndarray  # terms x dimensions
    vectors: np.ndarray  # labelled, of length 1
    labels: np.ndarray
    neighbours: int

    def embed(self, row: np.ndarray, bucket: np.ndarray, count: np.ndarray, rows: int) -> np.ndarray:
        """Vectors of length 1; of documents without a term of the space, zero."""
        order = np.argsort(row, kind="stable")
        row, bucket = row[order], bucket[order]
        weight = (np.log1p(count[order]) * self.idf[bucket]).astype(np.float32)
        out = np.zeros((rows, self.projection.shape[1]), np.float32)
        at = np.flatnonzero(np.r_[True, row[1:] != row[:-1]]) if len(row) else np.empty(0, np.int64)
        if len(at):
            out[row[at]] = np.add.reduceat(self.projection[bucket] * weight[:, None], at, axis=0)
        length = np.linalg.norm(out, axis=1, keepdims=True)
        return out / np.where(length > 0, length, 1)

    def vote(self, vectors: np.ndarray, block: int = 512) -> np.ndarray:
        """Mean label of the nearest labelled vectors, weighted by cosine; all that tie with the last one vote too."""
        prior = float(self.labels.mean()) if len(self.labels) else 0.5
        out = np.full(len(vectors), prior)
        k = min(self.neighbours, len(self.labels))
        for i in range(0, len(vectors) if k else 0, block):
            cosine = vectors[i : i + block] @ self.vectors.T
            last = np.partition(cosine, -k, axis=1)[:, -k][:, None]
            weight = np.where((cosine >= last) & (cosine > 0), cosine, 0)
            total = weight.sum(1)
            np.divide(weight @ self.labels, total, out=out[i : i + block], where=total > 0)
        return out


def document_frequency(docs: DataFrame, n_terms: int = TERMS) -> tuple[np.ndarray, int]:
    """In how many of all documents each term stands, and how many there are."""

    def count(batches):
        df, n = np.zeros(n_terms, np.int64), 0
        for _, buf, offs in K.text_chunks(batches):
            df += np.bincount(terms(buf, offs, n_terms)[1], minlength=n_terms)
            n += len(offs) - 1
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.r_[at, -1]), pa.array(np.r_[df[at], n])], names=["bucket", "n"])

    got = texts(docs, False).mapInArrow(count, "bucket bigint, n bigint").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()
    bucket, n = got["bucket"].to_numpy(), got["n"].to_numpy()
    out = np.zeros(n_terms, np.int64)
    out[bucket[bucket >= 0]] = n[bucket >= 0]
    return out, int(n[bucket < 0].sum())


class Sparse:
    """Rows of a matrix given as (row, column, value), with products that never hold it whole."""

    def __init__(self, row: np.ndarray, column: np.ndarray, value: np.ndarray, rows: int, columns: int):
        by_row, by_column = np.argsort(row, kind="stable"), np.argsort(column, kind="stable")
        self.ways = ((row[by_row], column[by_row], value[by_row], rows), (column[by_column], row[by_column], value[by_column], columns))

    @staticmethod
    def _times(way, dense: np.ndarray) -> np.ndarray:
        into, source, value, n = way
        out = np.zeros((n, dense.shape[1]), np.float32)
        for i in range(0, len(into), 1 << 17):
            part = slice(i, i + (1 << 17))
            at = np.flatnonzero(np.r_[True, into[part][1:] != into[part][:-1]])
            out[into[part][at]] += np.add.reduceat(dense[source[part]] * value[part, None], at, axis=0)
        return out

    def times(self, dense: np.ndarray) -> np.ndarray:
        return self._times(self.ways[0], dense)

    def transposed_times(self, dense: np.ndarray) -> np.ndarray:
        return self._times(self.ways[1], dense)


def fit_space(docs: DataFrame, labels: DataFrame, label: str = "quality", max_per_class: int = 2000, dimensions: int = 48, neighbours: int = 15, n_terms: int = TERMS) -> Space:
    """Latent-semantic space of at most ``max_per_class`` labelled documents of each class; term weights are from all documents."""
    df, n = document_frequency(docs, n_terms)
    idf = np.log((n + 1) / (df + 1)) + 0.05

    def sparse(batches):
        for rows, buf, offs in K.text_chunks(batches):
            row, bucket, count = terms(buf, offs, n_terms)
            order = np.argsort(row, kind="stable")
            cuts = np.searchsorted(row[order], np.arange(len(offs)))
            b, c = bucket[order].astype(np.int32), count[order].astype(np.int32)
            packed = [(b[i:j].tobytes(), c[i:j].tobytes()) for i, j in zip(cuts[:-1], cuts[1:])]
            yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(2), pa.array([p[0] for p in packed], pa.binary()), pa.array([p[1] for p in packed], pa.binary())], names=["doc_id", "label", "b", "c"])

    sample = labelled_sample(docs, labels, label, max_per_class, False).select("doc_id", "text", "label")
    got = sample.mapInArrow(sparse, "doc_id bigint, label int, b binary, c binary").toArrow().sort_by("doc_id")
    b = [np.frombuffer(x, np.int32) for x in got["b"].to_pylist()]
    c = [np.frombuffer(x, np.int32) for x in got["c"].to_pylist()]
    m = len(b)
    y = got["label"].to_numpy().astype(np.float64)
    if not m:
        return Space(idf, np.zeros((n_terms, 1), np.float32), np.zeros((0, 1), np.float32), y, neighbours)
    row, bucket, count = np.repeat(np.arange(m, dtype=np.int32), [len(x) for x in b]), np.concatenate(b), np.concatenate(c)
    value = (np.log1p(count) * idf[bucket]).astype(np.float32)
    value /= np.maximum(np.sqrt(np.bincount(row, value**2, minlength=m)), 1e-9).astype(np.float32)[row]
    x = Sparse(row, bucket, value, m, n_terms)
    d = max(1, min(dimensions, m, n_terms))
    # Randomised range finder with two power iterations.
    q = np.random.default_rng(7).standard_normal((n_terms, d + 8), np.float32)
    for _ in range(3):
        q, _ = np.linalg.qr(x.transposed_times(x.times(q)))
    _, _, v = np.linalg.svd(x.times(q), full_matrices=False)
    space = Space(idf, np.ascontiguousarray((q @ v.T)[:, :d], np.float32), np.zeros((0, d), np.float32), y, neighbours)
    # Some documents at a time: an embedding holds a row of the projection for each of their terms.
    first = np.searchsorted(row, np.arange(0, m + 256, 256))
    blocks = [space.embed(row[a:b] - 256 * i, bucket[a:b], count[a:b], min(256, m - 256 * i)) for i, (a, b) in enumerate(zip(first[:-1], first[1:])) if 256 * i < m]
    space.vectors = np.concatenate(blocks)
    return space


def neighbour_quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, space: Space | None = None, **fit) -> DataFrame:
    """doc_id, score (the neighbours' weighted vote for good quality) and keep, for every document.

    The labelled vectors that are broadcast are bounded by max_per_class, the projection by n_terms; every document is
    compared with all of them, exactly, and labelled ones that tie with the last neighbour vote too. A score at the
    threshold is kept. Whole texts are read, however long; no rows, no scores. An empty or null text has no terms but those of
    form and is judged by them; where no neighbour has a positive cosine, and where there are no
    labels, the score is the labels' mean (0.5). Rows without doc_id are left out, repeated rows come
    out as often as they came in, other columns are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(space or fit_space(docs, labels, **fit))

    def judge(batches):
        s = shared.value
        for rows, buf, offs in K.text_chunks(batches, size=2 << 20):
            p = s.vote(s.embed(*terms(buf, offs, len(s.idf)), len(offs) - 1))
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(p), pa.array(p >= threshold)], names=["doc_id", "score", "keep"])

    return texts(docs, False).mapInArrow(judge, "doc_id bigint, score double, keep boolean")
