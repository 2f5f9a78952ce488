"""SQL functions: linear_score(x1, x2, w1, w2), dual_x(w1, w2) and the table function topk_lookup(w1, w2, k)."""

from __future__ import annotations

from pyspark.sql import SparkSession


def register(spark: SparkSession) -> None:
    """Temporary SQL functions, inlined by the optimizer."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION linear_score(x1 BIGINT, x2 BIGINT, w1 BIGINT, w2 BIGINT) RETURNS BIGINT RETURN w1 * x1 + w2 * x2")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dual_x(w1 BIGINT, w2 BIGINT) RETURNS DOUBLE RETURN CASE WHEN w1 = 0 THEN double('Infinity') ELSE w2 / w1 END")


def register_lookup(index, name: str = "topk_lookup") -> None:
    """A SQL table function over an index: SELECT * FROM topk_lookup(w1, w2, k). It reads the runs of one strip.

    Weights as extreme as may be are cut at the frame, where nothing crosses any more; one of them may be zero. k above
    the index's cap raises an error, as do two weights of zero or one below it.
    """
    spark = index.parts.sparkSession
    index.parts.where("kind IN ('run', 'limit')").createOrReplaceTempView(f"{name}_runs")
    rows = index.strip_rows()
    one, two = index.spec.attributes
    first, last = min(r.x_from for r in rows), max(r.x_to for r in rows)
    # The strip is the last that begins not right of the query; compared by products, exactly.
    strips = ", ".join(f"named_struct('num', {r.lo_num}L, 'den', {r.lo_den}L, 'id', {r.strip_id}L)" for r in rows)
    wide = "CAST({} AS DECIMAL(19,0))"
    found = f"element_at(filter(array({strips}), (s, i) -> i = 0 OR {wide.format('p2')} * {wide.format('s.den')} >= {wide.format('s.num')} * {wide.format('p1')}), -1).id"
    spark.sql(f"""
        CREATE OR REPLACE TEMPORARY FUNCTION {name}(p1 BIGINT, p2 BIGINT, n INT) RETURNS TABLE (rank BIGINT, tuple_id BIGINT, score BIGINT) RETURN
        SELECT rank, tuple_id, score FROM (
            SELECT row_number() OVER (ORDER BY score DESC, tuple_id) AS rank, tuple_id, score FROM (
                SELECT DISTINCT r.tuple_id, ({one.hi} - r.b) * p1 + ({two.hi} - r.a) * p2 AS score
                FROM {name}_runs r
                WHERE r.strip_id = CASE WHEN n > {index.cap} THEN raise_error(concat('k = ', n, ', the index keeps {index.cap}'))
                                        WHEN p1 < 0 OR p2 < 0 OR p1 + p2 = 0 THEN raise_error('weights must not be negative, nor both zero')
                                        WHEN p2 = 0 THEN -1 WHEN p1 = 0 THEN -2 ELSE {found} END
                  AND CASE WHEN p1 = 0 OR p2 = 0 THEN 0D ELSE least(greatest(try_divide(p2, p1), {first}D), {last}D) END BETWEEN r.x_from AND r.x_to AND r.rank <= n))
        WHERE rank <= n
    """)
