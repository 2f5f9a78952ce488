"""The given tables as ranked data, and query relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from arrank.functions.spec import Attribute, RankSpec
from arrank.sources.store import cut


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


CENTS = 100
DAYS = "unix_date(cast({} as date))"
#: lineitem has no key of one column; the packed key repeats at most a few times, which the ordinal tells apart.
PACKED = "((l_orderkey * 8 + l_linenumber) * 65536 + l_partkey) * 1024 + l_suppkey"


def lineitem_keyed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem's ranked columns with line_id. The packed keys that repeat are found once and stored; only their rows are numbered by a window, all others pass without an exchange."""
    from pyspark.sql import Window

    own = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_extendedprice", "l_shipdate", "l_quantity", "l_discount", "l_tax", F.expr(PACKED).alias("packed"))
    again = cut(own.groupBy("packed").agg(F.count("*").alias("n")).where(F.col("n") > 1).select("packed"))
    order = Window.partitionBy("packed").orderBy("l_extendedprice", "l_shipdate", "l_quantity")
    part = lambda how, ordinal: own.join(again, "packed", how).select(*own.columns, (F.col("packed") * 4 + ordinal).alias("line_id"))
    return part("left_anti", F.lit(0)).unionByName(part("left_semi", F.row_number().over(order) - 1))


def orders_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders, customer = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    return orders.select("o_orderkey", "o_custkey", "o_totalprice", "o_orderdate").join(customer.select("c_custkey", "c_acctbal", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))


def shaped(spark: SparkSession, sf_dir: str, shape: str) -> DataFrame:
    """tuple_id, x1, x2 of orders with their customer's balance: 'uniform', 'correlated' or 'anticorrelated', in integers."""
    base = orders_customer(spark, sf_dir).select(F.col("o_orderkey").cast("bigint").alias("tuple_id"), F.round(F.col("o_totalprice") * CENTS).cast("bigint").alias("u"), F.round(F.col("c_acctbal") * CENTS).cast("bigint").alias("w"))
    if shape == "uniform":
        return base.select("tuple_id", F.col("u").alias("x1"), F.col("w").alias("x2"))
    ends = base.agg(F.min("u").alias("lo_u"), F.max("u").alias("hi_u"), F.min("w").alias("lo_w"), F.max("w").alias("hi_w"))
    v = F.expr("(w - lo_w) * (hi_u - lo_u) DIV (hi_w - lo_w)")
    lead = F.col("u") if shape == "correlated" else F.col("hi_u") - F.col("u")
    return base.crossJoin(F.broadcast(ends)).select("tuple_id", F.col("u").alias("x1"), (9 * lead + v).alias("x2"))


def plain(tuple_id: str = "tuple_id") -> RankSpec:
    return RankSpec(tuple_id, (Attribute("x1"), Attribute("x2")))


FIXTURES = {
    "orders_date": ("orders", RankSpec("o_orderkey", (Attribute("o_totalprice", CENTS), Attribute(DAYS.format("o_orderdate"))))),
    "part": ("part", RankSpec("p_partkey", (Attribute("p_size"), Attribute("p_retailprice", CENTS)))),
    "supplier": ("supplier", RankSpec("s_suppkey", (Attribute("s_acctbal", CENTS), Attribute("pmod(s_suppkey * 7919, 1009)")))),
    "events": ("events", RankSpec("event_id", (Attribute("value", CENTS), Attribute("cast(get_json_object(props, '$.k') as bigint)")))),
    "events_drift": ("events", RankSpec("event_id", (Attribute("round(value * 100) * (30 + datediff(cast(ts as date), date'2024-01-01'))"), Attribute("cast(get_json_object(props, '$.k') as bigint)")))),
    "lineitem": ("lineitem_keyed", RankSpec("line_id", (Attribute("l_extendedprice", CENTS), Attribute(DAYS.format("l_shipdate"))))),
    "lineitem_coarse": ("lineitem_keyed", RankSpec("line_id", (Attribute("l_quantity"), Attribute("l_extendedprice", CENTS)))),
    "lineitem_ties": ("lineitem_keyed", RankSpec("line_id", (Attribute("l_discount", CENTS), Attribute("l_tax", CENTS)))),
    "documents": ("documents", RankSpec("doc_id", (Attribute("n_chars"), Attribute("cast(substring(source, 4) as bigint)")))),
    "orders_3d": ("orders_customer", RankSpec("o_orderkey", (Attribute("o_totalprice", CENTS), Attribute(DAYS.format("o_orderdate")), Attribute("c_acctbal", CENTS)))),
}


def vectors(d: int) -> RankSpec:
    return RankSpec("vec_id", tuple(Attribute(f"element_at(embedding, {i + 1})", 1_000_000) for i in range(d)))


def fixture(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, RankSpec]:
    """Points and their resolved spec."""
    if name in ("uniform", "correlated", "anticorrelated"):
        points, spec = shaped(spark, sf_dir, name), plain()
        return points, spec.resolve(points)
    if name.startswith("vectors"):
        source, spec = table(spark, sf_dir, "embeddings"), vectors(int(name[7:]))
    else:
        source, spec = FIXTURES[name]
        source = lineitem_keyed(spark, sf_dir) if source == "lineitem_keyed" else orders_customer(spark, sf_dir) if source == "orders_customer" else table(spark, sf_dir, source)
    spec = spec.resolve(source)
    return spec.points(source), spec


def queries(spark: SparkSession, spec: RankSpec, m: int = 32, k: int = 20, family: str = "mixed") -> DataFrame:
    """query_id, w1, w2, .., k: m queries with integer weights, on the normalised scale, as raw ones.

    mixed: the weights of many ratios; angle: equal angles; skewed: one attribute up to a thousand times the other.
    """
    import math

    rows = []
    steps = ((7, 23), (11, 19), (5, 17), (13, 29), (3, 13), (17, 31), (9, 37), (15, 41))
    for q in range(m):
        if family == "mixed":
            w = tuple(1 + (s * q) % p for (s, p), _ in zip(steps, spec.attributes))
        elif family == "angle":
            t = math.pi / 2 * (q + 0.5) / m
            w = (max(1, round(1000 * math.cos(t))), max(1, round(1000 * math.sin(t))))
        else:
            w = (1, 1 + q * 37) if q % 2 else (1 + q * 37, 1)
        rows.append((q, *spec.raw_weights(w), k))
    for r in rows:
        spec.check(r[1:-1])
    names = [f"w{i + 1}" for i in range(len(spec.attributes))]
    return spark.createDataFrame(rows, "query_id bigint, " + "".join(f"{n} bigint, " for n in names) + "k int")


def read_queries(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    """A query relation from 'csv' (with header) or 'json' files: query_id, w1, w2, k."""
    reader = spark.read.schema("query_id bigint, w1 bigint, w2 bigint, k int")
    return reader.csv(path, header=True) if fmt == "csv" else reader.json(path)


def reduced(queries: DataFrame) -> DataFrame:
    """Queries of one direction made one: (w1, w2) by their greatest common divisor, the largest k, and query_ids."""
    from pyspark.sql import Window

    def euclid(a, b):
        pair = F.aggregate(F.sequence(F.lit(1), F.lit(96)), F.struct(a.alias("a"), b.alias("b")), lambda s, _: F.struct(F.when(s["b"] == 0, s["a"]).otherwise(s["b"]).alias("a"), F.when(s["b"] == 0, F.lit(0).cast("bigint")).otherwise(s["a"] % s["b"]).alias("b")))
        return pair["a"]

    g = euclid(F.col("w1"), F.col("w2"))
    return queries.select("query_id", (F.col("w1") / g).cast("bigint").alias("w1"), (F.col("w2") / g).cast("bigint").alias("w2"), "k").groupBy("w1", "w2").agg(F.max("k").alias("k"), F.sort_array(F.collect_list("query_id")).alias("query_ids"))
