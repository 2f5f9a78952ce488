"""What the operators of this subpackage share: inputs, shared folders, checkpoints and packed rows."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from arrank.llm import kernels as K


def texts(docs: DataFrame, lower: bool = True, *more: Column) -> DataFrame:
    """``doc_id`` and ``text`` alone, so that no other column of the input can clash.

    A null text counts as empty. Rows without doc_id are left out: a search or a
    count can't name them; filtering stages keep them as they are.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.where(F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("bigint").alias("doc_id"), (F.lower(text) if lower else text).alias("text"), *more)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def shared_folder(spark: SparkSession) -> str:
    """The cluster's shared folder, spark.checkpoint.dir.

    Only where that is unset and everything runs in one machine (tests) one of our own; on a cluster executors
    could not see it, so there it is an error.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not folder:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if current.isDefined():
            return current.get()
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors see")
        folder = tempfile.mkdtemp(prefix="arrank-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder


#: Folders of the scratch() blocks that are open, innermost last.
_open: list[list[str]] = []


@contextmanager
def scratch(spark: SparkSession):
    """What operators store within the block goes when it ends; a result must be written somewhere else before."""
    _open.append([])
    try:
        yield
    finally:
        drop_tables(spark, _open.pop())


def drop_tables(spark: SparkSession, paths: list[str]) -> None:
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for p in paths:
        path = jvm.org.apache.hadoop.fs.Path(p)
        path.getFileSystem(conf).delete(path, True)


def stored(df: DataFrame, name: str = "cut") -> DataFrame:
    """Computed once, written as a Parquet table in the shared folder and read from there; later reads survive the loss of executors."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    if _open:
        _open[-1].append(path)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


cut = stored


def without(docs: DataFrame, rejected: DataFrame) -> DataFrame:
    """docs but for those whose doc_id is in ``rejected``; every column stays, and so do rows without doc_id."""
    gone = rejected.select(F.col("doc_id").alias("__gone_doc_id")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["__gone_doc_id"], "left_anti")


def give_back() -> None:
    """Memory that this process has freed goes back to the system; else Arrow and glibc keep it for later. With another libc Arrow's does."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError, TypeError):
        pass


# Packed postings: rows (part, ids, hashes, docs, places) of a few hundred KB each instead of a
# row per posting. Hashes are sorted and stored as differences of as few bytes as they need.

PACKED = "part int, ids binary, width int, hashes binary, docs binary, places binary"
_PACKED = pa.schema([("part", pa.int32()), ("ids", pa.binary()), ("width", pa.int32()), ("hashes", pa.binary()), ("docs", pa.binary()), ("places", pa.binary())])


class Packer:
    """Collects (document, hash, place) and yields packed rows, ``parts`` to a flush, by the hash's highest bits."""

    def __init__(self, parts: int, bits: int = 64, size: int = 1 << 20, places: bool = True):
        self.parts, self.bits, self.size, self.with_places = parts, bits, size, places
        self.clear()

    def clear(self):
        self.ids, self.hashes, self.docs, self.places, self.count, self.n_ids = [], [], [], [], 0, 0

    def add(self, ids: np.ndarray, row: np.ndarray, hashes: np.ndarray, places: np.ndarray):
        """row: which of ids each hash belongs to."""
        if self.n_ids and self.n_ids + len(ids) > 65_000:
            yield self.flush()
        for i in range(0, max(1, len(ids)), 65_000):
            own = (row >= i) & (row < i + 65_000) if len(ids) > 65_000 else slice(None)
            part = ids[i : i + 65_000]
            self.ids.append(part)
            self.hashes.append(hashes[own] >> np.uint64(64 - self.bits))
            self.docs.append((row[own] - i + self.n_ids).astype(np.uint16))
            self.places.append(places[own].astype(np.uint32) if self.with_places else None)
            self.n_ids += len(part)
            self.count += len(self.hashes[-1])
            if self.count >= self.size or len(ids) > 65_000:
                yield self.flush()

    def flush(self) -> pa.RecordBatch:
        h = np.concatenate(self.hashes) if self.hashes else np.empty(0, np.uint64)
        d = np.concatenate(self.docs) if self.hashes else np.empty(0, np.uint16)
        p = np.concatenate(self.places) if self.hashes and self.with_places else None
        ids = np.concatenate(self.ids) if self.ids else np.empty(0, np.int64)
        self.clear()
        order = np.argsort(h, kind="stable")
        h, d = h[order], d[order]
        if p is None:
            fresh = np.r_[True, (h[1:] != h[:-1]) | (d[1:] != d[:-1])] if len(h) else np.empty(0, bool)
            h, d = h[fresh], d[fresh]
        else:
            p = p[order]
        part = part_of(h, self.parts, self.bits)
        cuts = np.searchsorted(part, np.arange(self.parts + 1))
        raw, out = ids.tobytes(), []
        for j in range(self.parts):
            a, b = cuts[j], cuts[j + 1]
            if a == b:
                continue
            step = np.diff(h[a:b], prepend=np.uint64(0))
            width = K.bytes_needed(int(step.max()))
            out.append((j, raw, width, K.planes(step, width), K.planes(d[a:b], 2), K.planes(p[a:b], 4) if p is not None else b""))
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), _PACKED.types)], schema=_PACKED) if out else pa.RecordBatch.from_pylist([], schema=_PACKED)


def part_of(hashes: np.ndarray, parts: int, bits: int = 64) -> np.ndarray:
    top = (hashes >> np.uint64(bits - 32)).astype(np.uint64)
    return (top * np.uint64(parts) >> np.uint64(32)).astype(np.int32)


def unpack(batches) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes, doc_ids and places of all packed rows."""
    hs, ds, ps = [], [], []
    for batch in batches:
        for row in batch.to_pylist():
            hs.append(np.cumsum(K.from_planes(row["hashes"], row["width"]), dtype=np.uint64))
            ds.append(np.frombuffer(row["ids"], np.int64)[K.from_planes(row["docs"], 2)])
            ps.append(K.from_planes(row["places"], 4).astype(np.uint32))
    if not hs:
        return np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.uint32)
    return np.concatenate(hs), np.concatenate(ds), np.concatenate(ps)


def by_part(df: DataFrame, parts: int) -> DataFrame:
    """Each part in a task of its own."""
    return df.repartitionById(parts, F.col("part"))
