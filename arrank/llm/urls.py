"""URL filter: logistic regression on hashed character n-grams of host and path."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from arrank.llm import kernels as K
from arrank.llm.linear import fit_sparse, sigmoid

SIZES, BUCKETS = (3, 4, 5), 1 << 15

_BAD_WORDS = """spam adult sex nude drugs hack casino jackpot betting bets slots poker roulette lottery porn xxx escort camgirls hookup viagra cialis pills steroids
pharmacy warez crack keygen torrent nulled phishing malware payday loans replica knockoff free win winner bonus prizes cheap discount
deals clicks banner popup adserver tracker spam bulkmail getrich crypto doubler forex signals followers likes""".split()
_GOOD_WORDS = """news library school science museum research garden recipes history travel weather music health city council guide archive
forum wiki docs journal university theatre football chess bakery hospital railway parliament castle mountain river bicycle physics
biology language dictionary atlas orchestra novel poetry gazette tribune institute observatory harbour village kitchen""".split()


def seed_rows() -> list[tuple[str, int]]:
    """A small labelled table (label 1: to be blocked) of made-up addresses under reserved domains.

    Both classes have the same forms and differ in their words; neutral hosts of syllables, of many kinds, are good.
    """
    rows = []
    for words, label in ((_BAD_WORDS, 1), (_GOOD_WORDS, 0)):
        for i, w in enumerate(words):
            o, tld = words[(i * 5 + 7) % len(words)], ("com", "net", "org")[i % 3]
            rows += [(u, label) for u in (
                f"http://www.{w}{i}.example.{tld}/", f"https://{w}-{o}.example.{tld}/{o}/{i * 37}", f"https://m.{w}.example.{tld}/en/{i}.html",
                f"http://blog.site{i}.example.{tld}/{w}/{o}.html", f"https://best{w}4u.example.{tld}/index.php?id={i}", f"http://{o}-{w}.example.{tld}/de/{i * 13}#top",
            )]
            # And the paths of any site, on hosts of one word or two, so that a path alone tells nothing.
            rows += [(_address(f"{w}-{o}" if k % 2 else f"{w}{k}" if k % 4 else w, 13 * i + 5 * k), label) for k in range(12)]
    starts, ends = "b c ch d f fl g gr h j k l m n p pr qu r s sh st t th tr v w z".split(), "a al an ar e el en er es ing ion i in is o on or ou u un le ly nd nt re".split()
    for i in range(1200):
        host = "".join(starts[(i * a + c) % len(starts)] + ends[(i * b + c) % len(ends)] for a, b, c in ((7, 11, 0), (5, 3, 4), (i // 27 + 1, i // 24 + 2, 9))[: 2 + i % 2])
        rows.append((_address(host, i), 0))
    return rows


def _address(host: str, i: int) -> str:
    prefix, lang, tld = ("", "www.", "blog.", "m.")[i % 4], ("en", "de", "fr", "es")[i // 4 % 4], ("com", "net", "org")[i % 3]
    return f"https://{prefix}{host}.example.{tld}/{lang}/{i * 7919 % 9973}" + ("", ".html", "/", "?page=2")[i // 3 % 4]


def labelled_urls(spark: SparkSession, path: str) -> DataFrame:
    """A labelled table of one's own, url and label (1: to be blocked), from CSV with a header or from Parquet."""
    rows = spark.read.schema("url string, label int").csv(path, header=True) if path.endswith((".csv", ".csv.gz")) else spark.read.parquet(path)
    return rows.select(F.col("url").cast("string").alias("url"), F.col("label").cast("int").alias("label"))


def _parts(url):
    """Host and path of a URL column, in lower case; query and fragment are dropped."""
    clean = F.regexp_replace(F.lower(F.trim(F.coalesce(url.cast("string"), F.lit("")))), "^[a-z][a-z0-9+.-]*://", "")
    clean = F.regexp_replace(clean, "[?#].*$", "")
    host = F.regexp_extract(clean, "^([^/]*)", 1)
    return host, F.regexp_replace(clean, "^[^/]*", "")


def _grams(column: pa.Array, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Row and bucket of every n-gram of every row, with a mark before and after each text."""
    buf, offs = K.utf8(column)
    n = np.diff(offs)
    at = np.arange(len(buf)) + 1 + 2 * np.repeat(np.arange(len(n)), n)
    marked = np.full(len(buf) + 2 * len(n), 1, np.uint64)
    marked[at] = buf
    first = offs + 2 * np.arange(len(offs))
    own, left = K.owner(first), K.room(first, len(marked))
    rows, buckets = [], []
    h = np.full(len(marked), seed, np.uint64)
    for k in range(max(SIZES)):
        h = h[: len(marked) - k] * np.uint64(1_000_003) + marked[k:]
        if k + 1 in SIZES:
            ok = np.flatnonzero(left[: len(h)] > k)
            rows.append(own[ok])
            buckets.append((K.mix(h[ok] + np.uint64(k)) % np.uint64(BUCKETS)).astype(np.int64))
    return np.concatenate(rows), np.concatenate(buckets)


def _features(host: pa.Array, path: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, bucket and value of each feature; those of a row's host are of length 1 together, and so are those of its path, so that a long path drowns no host."""
    out = []
    for part, seed in ((host, 11), (path, 23)):
        row, bucket = _grams(part, seed)
        key, count = np.unique(row * BUCKETS + bucket, return_counts=True)
        row = key // BUCKETS
        out.append((row, key % BUCKETS, np.sqrt(count / np.bincount(row, count, minlength=len(host))[row])))
    return tuple(np.concatenate(c) for c in zip(*out))


def train(labelled: DataFrame, max_rows: int = 5000, l2: float = 1e-4) -> np.ndarray:
    """Weights (intercept last) from at most ``max_rows`` rows (url, label), taken in order of the url's hash; null labels are left out."""
    host, path = _parts(F.col("url"))
    rows = labelled.where("url is not null and label is not null").select(host.alias("host"), path.alias("path"), F.col("label").cast("double").alias("label"), F.xxhash64("url").alias("h"))
    got = rows.orderBy("h", "host", "path", "label").limit(max_rows).toArrow()
    row, bucket, value = _features(got["host"].combine_chunks(), got["path"].combine_chunks()) if got.num_rows else (np.empty(0, int),) * 3
    used, column = np.unique(bucket, return_inverse=True)
    fitted = fit_sparse(row, column, value, len(used), got["label"].to_numpy().astype(np.float64), l2, 400)
    w = np.zeros(BUCKETS + 1, np.float32)
    w[used], w[-1] = fitted[:-1], fitted[-1]
    return w


def url_filter(pages: DataFrame, labelled: DataFrame | None = None, threshold: float = 0.5, max_rows: int = 5000) -> DataFrame:
    """page_id, url, score (probability that the address should be blocked) and keep for every page.

    Without ``labelled`` (url, label; see labelled_urls) the small built-in table of made-up addresses is used. A null or
    empty url has no host to trust: score null, keep false. A score at the threshold is blocked. No pages, no rows. Null page_ids are carried through; repeated rows come out
    as often as they came in; other columns (the html above all) are not read. Addresses are used
    whole, however long.
    """
    spark: SparkSession = pages.sparkSession
    if labelled is None:
        labelled = spark.createDataFrame(seed_rows(), "url string, label int")
    weights = spark.sparkContext.broadcast(train(labelled, max_rows))
    host, path = _parts(F.col("url"))
    own = pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), host.alias("host"), path.alias("path"))

    def score(batches):
        w = weights.value
        for b in batches:
            row, bucket, value = _features(b.column(2), b.column(3))
            p = sigmoid(np.bincount(row, w[bucket] * value, minlength=b.num_rows) + w[-1])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(p, mask=np.diff(K.utf8(b.column(2))[1]) == 0)], names=["page_id", "url", "score"])

    scored = own.mapInArrow(score, "page_id bigint, url string, score double")
    return scored.withColumn("keep", F.coalesce(F.col("score") < threshold, F.lit(False)))
