"""Passages that stand in more than one place: what level-wise doubling and the run-length index share.

Both look for windows of ``length`` tokens that repeat and need no comparison of all windows with
all. Each ``length``-token window chooses one short window inside it by hash (kernels.anchors), and
equal windows choose alike. Only short windows chosen somewhere are sent over the network, about
two of ``length - short + 2``; where one repeats, the tokens around it are looked at closely. So the
result is that of comparing every window, at a fraction of the shuffle.

A window repeats if it stands at two different (doc_id, position) pairs, in one document or in two.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.llm import kernels as K
from arrank.llm.common import PACKED, Packer, by_part, partitions, texts, unpack

SPANS = "doc_id bigint, starts binary, ends binary, extra_starts binary, extra_ends binary"


def binaries(values: np.ndarray, cuts: np.ndarray) -> pa.Array:
    """A binary value for each slice [cuts[i], cuts[i+1]) of ``values``."""
    width = values.dtype.itemsize
    return pa.Array.from_buffers(pa.binary(), len(cuts) - 1, [None, pa.py_buffer((cuts * width).astype(np.int32)), pa.py_buffer(np.ascontiguousarray(values))])


def groups(sorted_values: np.ndarray) -> np.ndarray:
    """Start of each run of equal values."""
    return np.flatnonzero(np.r_[True, sorted_values[1:] != sorted_values[:-1]]) if len(sorted_values) else np.empty(0, np.int64)


def repeated_entries(h: np.ndarray, doc: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Documents and places of the hashes that stand at two or more, and which are not the first of theirs."""
    order = np.lexsort((place, doc, h))
    h, doc, place = h[order], doc[order], place[order]
    if len(h):
        fresh = np.r_[True, (h[1:] != h[:-1]) | (doc[1:] != doc[:-1]) | (place[1:] != place[:-1])]
        h, doc, place = h[fresh], doc[fresh], place[fresh]
    at = groups(h)
    size = np.diff(np.r_[at, len(h)])
    keep = np.repeat(size > 1, size)
    later = np.ones(len(h), bool)
    later[at] = False
    return doc[keep], place[keep], later[keep]


def find_anchors(docs: DataFrame, short: int, length: int) -> DataFrame:
    """doc_id and places (uint32, as bytes) of the chosen short windows that repeat; several rows a document."""
    parts = partitions(docs.sparkSession)

    def choose(batches):
        packer = Packer(parts)
        for rows, buf, offs in K.text_chunks(batches):
            tokens, first = K.tokenise(buf, offs)
            at, h = K.anchors(tokens, first, short, length)
            row = np.searchsorted(first, at, "right") - 1
            yield from packer.add(K.longs(rows.column(0)), row, h, at - first[row])
        yield packer.flush()

    def find(batches):
        doc, place, _ = repeated_entries(*unpack(batches))
        order = np.argsort(doc, kind="stable")
        doc, place = doc[order], place[order].astype(np.uint32)
        at = groups(doc)
        yield pa.RecordBatch.from_arrays([pa.array(doc[at]), binaries(place, np.r_[at, len(doc)])], names=["doc_id", "places"])

    return by_part(texts(docs).mapInArrow(choose, PACKED), parts).mapInArrow(find, "doc_id bigint, places binary")


def with_anchors(docs: DataFrame, short: int, length: int) -> DataFrame:
    """doc_id, text in lower case and the list of places, of the documents with a repeated short window."""
    found = find_anchors(docs, short, length).groupBy("doc_id").agg(F.collect_list("places").alias("places"))
    # Both sides grow with the input: the same plan at every size.
    return texts(docs).hint("merge").join(found, "doc_id").select("doc_id", "text", "places")


def places_of(rows: pa.RecordBatch, first: np.ndarray) -> np.ndarray:
    """Positions in the chunk's token array of the places of all rows, sorted."""
    lists = rows.column(2).to_pylist()
    counts = [sum(len(x) for x in one) // 4 for one in lists]
    flat = np.frombuffer(b"".join(x for one in lists for x in one), np.uint32).astype(np.int64)
    return np.sort(flat + np.repeat(first[:-1], counts))


def gather_spans(pieces: DataFrame) -> DataFrame:
    """One row per document: spans (all repeated) and extra (not the first occurrence), as arrays of structs of token numbers."""

    def merge(batches):
        for b in batches:
            out = []
            for i in range(0, b.num_columns - 1, 2):
                raw = [b.column(i + 1).to_pylist(), b.column(i + 2).to_pylist()]
                counts = [sum(len(x) for x in one) // 4 for one in raw[0]]
                start, end = (np.frombuffer(b"".join(x for one in r for x in one), np.uint32).astype(np.int64) for r in raw)
                row, s, e = K.union(np.repeat(np.arange(b.num_rows), counts), start, end)
                cuts = np.searchsorted(row, np.arange(b.num_rows + 1)).astype(np.int32)
                out.append(pa.ListArray.from_arrays(pa.array(cuts), pa.StructArray.from_arrays([pa.array(s), pa.array(e)], names=["from", "to"])))
            yield pa.RecordBatch.from_arrays([b.column(0), *out], names=["doc_id", "spans", "extra"])

    each = pieces.groupBy("doc_id").agg(*(F.collect_list(c).alias(c) for c in ("starts", "ends", "extra_starts", "extra_ends")))
    return each.mapInArrow(merge, "doc_id bigint, spans array<struct<from: bigint, to: bigint>>, extra array<struct<from: bigint, to: bigint>>")


def cut_spans(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """docs with the tokens of ``extra`` taken out of text, each up to the next token; n_chars, if there, follows.

    Documents without spans stay as they are, whatever their other columns.
    """
    own = spans.select(F.col("doc_id").alias("__span_doc_id"), F.col("extra").alias("__extra")).where(F.size("__extra") > 0)

    def trim(text: pa.Array, extra: pa.Array) -> pa.Array:
        out = []
        for t, cuts in zip(text.to_pylist(), extra.to_pylist()):
            if t and cuts:
                raw = t.encode()
                buf = np.frombuffer(raw, np.uint8)
                start, _, _ = K.spans(buf, np.array([0, len(buf)]))
                kept, at = [], 0
                for c in cuts:
                    kept.append(raw[at : start[c["from"]]])
                    at = start[c["to"]] if c["to"] < len(start) else len(raw)
                t = (b"".join(kept) + raw[at:]).decode()
            out.append(t)
        return pa.array(out, pa.string())

    trim.__annotations__ = {"text": pa.Array, "extra": pa.Array, "return": pa.Array}
    joined = docs.join(own, docs["doc_id"] == own["__span_doc_id"], "left")
    # Python only sees the rows that change.
    text = F.when(F.col("__extra").isNull(), F.col("text")).otherwise(F.arrow_udf(trim, "string")("text", F.coalesce("__extra", F.array().cast("array<struct<from: bigint, to: bigint>>"))))
    changed = joined.where("__extra IS NOT NULL").withColumn("text", text)
    if "n_chars" in docs.columns:
        changed = changed.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    same = joined.where("__extra IS NULL")
    return changed.select(*docs.columns).unionByName(same.select(*docs.columns))
