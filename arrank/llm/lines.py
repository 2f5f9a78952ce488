"""Quality rule: lines that many documents of a host share are removed, documents that little is left of are rejected."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from arrank.llm.common import cut, texts

#: Frequent lines are broadcast as 8-byte hashes up to this size; beyond it they are joined.
BROADCAST_BYTES = 16 << 20


def _normal(line: Column) -> Column:
    return F.trim(F.regexp_replace(F.lower(line), "[ \\t\\r\\f]+", " "))


def line_frequency(docs: DataFrame, max_docs: int = 20, min_left: float = 0.5, host: str = "source", broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Documents that stay, without the lines that more than ``max_docs`` distinct documents of their host have.

    Lines are compared in lower case with white space collapsed, per host. A document stays if some
    text is left and the characters left (of normalised lines) are at least ``min_left`` of what it had.
    Columns: doc_id, text, n_lines, n_removed.

    Blank lines are neither counted nor removed. A null host is a host of its own, a null text is
    empty, and empty documents are rejected. Rows without doc_id are left out. A row that repeats
    counts its document once and comes out as often as it came in. Other columns are ignored. The
    whole of every text is used; no rows in, no rows out.
    """
    own = texts(docs, False, F.coalesce(F.col(host).cast("string"), F.lit("")).alias("host"))
    lines = own.withColumn("lines", F.split("text", "\n", -1)).withColumn("normal", F.transform("lines", _normal))
    lines = lines.withColumn("keys", F.transform("normal", lambda x: F.when(x != "", F.xxhash64(F.col("host"), x))))
    each = lines.select("doc_id", F.explode(F.array_distinct("keys")).alias("key")).where("key is not null")
    frequent = cut(each.groupBy("key").agg(F.count_distinct("doc_id").alias("n")).where(F.col("n") > max_docs).select("key"))
    if frequent.count() * 8 <= broadcast_bytes:
        known = np.sort(frequent.toArrow()["key"].to_numpy())
        shared = docs.sparkSession.sparkContext.broadcast(known)

        def flag(keys: pa.Array) -> pa.Array:
            flat = keys.flatten()
            values = flat.fill_null(0).to_numpy(zero_copy_only=False)
            hot = shared.value
            at = np.minimum(np.searchsorted(hot, values), max(0, len(hot) - 1))
            found = (hot[at] == values) & ~flat.is_null().to_numpy(zero_copy_only=False) if len(hot) else np.zeros(len(values), bool)
            offsets = keys.offsets
            return pa.ListArray.from_arrays(pa.array(offsets.to_numpy() - offsets[0].as_py(), pa.int32()), pa.array(found))

        flag.__annotations__ = {"keys": pa.Array, "return": pa.Array}
        marked = lines.withColumn("hot", F.arrow_udf(flag, "array<boolean>")("keys"))
    else:
        per_doc = each.join(frequent, "key", "left_semi").distinct().groupBy("doc_id").agg(F.collect_list("key").alias("bad"))
        marked = lines.join(per_doc, "doc_id", "left").withColumn("hot", F.transform("keys", lambda k: F.coalesce(F.array_contains("bad", k), F.lit(False))))
    size = lambda c: F.aggregate(c, F.lit(0), lambda a, x: a + F.length(x))
    left = marked.withColumn("stay", F.filter("normal", lambda x, i: ~F.element_at("hot", i + 1)))
    return (
        left.withColumn("had", size("normal"))
        .withColumn("has", size("stay"))
        .where((F.col("has") > 0) & (F.col("has") >= F.lit(min_left) * F.col("had")))
        .select(
            "doc_id",
            F.array_join(F.filter("lines", lambda x, i: ~F.element_at("hot", i + 1)), "\n").alias("text"),
            F.size("lines").cast("bigint").alias("n_lines"),
            (F.size("lines") - F.size("stay")).cast("bigint").alias("n_removed"),
        )
    )


def line_frequency_sql(max_docs: int = 20, min_left: float = 0.5) -> str:
    """The same over DuckDB's ``documents``."""
    return f"""
    WITH each AS (
        SELECT doc_id, coalesce(source, '') AS host, x.i AS i, x.line AS line,
               trim(regexp_replace(lower(x.line), '[ \\t\\r\\f]+', ' ', 'g')) AS normal
        FROM documents, LATERAL (SELECT unnest(string_split(coalesce(text, ''), chr(10))) AS line,
                                        generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i) x
        WHERE doc_id IS NOT NULL
    ), frequent AS (
        SELECT host, normal FROM each WHERE normal <> '' GROUP BY host, normal HAVING count(DISTINCT doc_id) > {max_docs}
    ), judged AS (
        SELECT e.*, f.normal IS NOT NULL AS hot FROM each e LEFT JOIN frequent f ON e.host = f.host AND e.normal = f.normal
    ), summed AS (
        SELECT doc_id, coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT hot), '') AS text, count(*) AS n_lines,
               CAST(count(*) FILTER (WHERE hot) AS BIGINT) AS n_removed,
               sum(length(normal)) AS had, coalesce(sum(length(normal)) FILTER (WHERE NOT hot), 0) AS has
        FROM judged GROUP BY doc_id
    )
    SELECT doc_id, text, n_lines, n_removed FROM summed WHERE has > 0 AND has >= {min_left} * had
    """
