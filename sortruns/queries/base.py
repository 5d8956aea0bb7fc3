"""Registry of queries and the streams that they run on, in Spark and in SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.arrival import IDS, arranged, placed
from ..functions.keys import cents, micros

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Register a query, with SQL that gives the same rows if there is any."""

    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


def table(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


#: name -> (table, arrival, key in Spark, arrival and key in SQL)
STREAMS = {
    "orders": ("orders", "o_orderkey", lambda: cents("o_totalprice"), "o_orderkey", "CAST(round(o_totalprice * 100) AS BIGINT)"),
    "events": ("events", "event_id", lambda: micros("ts"), "event_id", "epoch_us(ts)"),
    "values": ("events", "event_id", lambda: cents("value"), "event_id", "CAST(round(value * 100) AS BIGINT)"),
    "part": ("part", "p_partkey", lambda: cents("p_retailprice"), "p_partkey", "CAST(round(p_retailprice * 100) AS BIGINT)"),
    "customer": ("customer", "c_custkey", lambda: cents("c_acctbal"), "c_custkey", "CAST(round(c_acctbal * 100) AS BIGINT)"),
}


def stream(spark: SparkSession, d: str, name: str) -> DataFrame:
    """(arrival, key) in the natural order of a table."""
    t, arrival, key, _, _ = STREAMS[name]
    return table(spark, d, t).select(F.col(arrival).cast("long").alias("arrival"), key().alias("key"))


def stream_sql(name: str) -> str:
    t, _, _, arrival, key = STREAMS[name]
    return f"SELECT CAST({arrival} AS BIGINT) AS arrival, {key} AS key FROM {t}"


def price_ranks(spark: SparkSession, d: str) -> DataFrame:
    """lineitem with its price ranks r, which are kept as files for all shapes that are made of them."""
    rows = table(spark, d, "lineitem").select(*IDS, cents("l_extendedprice").alias("price"))
    return placed(rows, ["price", *IDS, "price"], "r")


def in_shape(ranks: DataFrame, shape: str, sections: int = 50) -> DataFrame:
    """Price ranks as distinct keys in an input shape."""
    return arranged(ranks, [*IDS, "price"], shape, sections).select("arrival", F.col("r").alias("key"))


def ranked(spark: SparkSession, d: str, shape: str, sections: int = 50) -> DataFrame:
    """lineitem's price ranks as distinct keys in an input shape."""
    return in_shape(price_ranks(spark, d), shape, sections)


def ranked_sql(shape: str, sections: int = 50) -> str:
    price = "CAST(round(l_extendedprice * 100) AS BIGINT)"
    ids = ", ".join([*IDS, price])
    r = f"""SELECT row_number() OVER (ORDER BY {price}, {ids}) - 1 AS r, count(*) OVER () AS n,
      row_number() OVER (ORDER BY md5(concat_ws('|', {ids})), {ids}) - 1 AS rnd FROM lineitem"""
    a = {
        "sorted": "r", "reverse": "n - 1 - r", "random": "rnd",
        "mixed": "CASE WHEN r < (n + 1) // 2 THEN 2 * r ELSE 2 * (n - 1 - r) + 1 END",
        "mixed_diverging": "n - 1 - CASE WHEN r < (n + 1) // 2 THEN 2 * r ELSE 2 * (n - 1 - r) + 1 END",
        "mixed_crossing": "CASE WHEN r % 2 = 0 THEN r ELSE 2 * (n // 2) - r END",
        "alternating": f"row_number() OVER (ORDER BY r % {sections}, CASE WHEN r % {sections} % 2 = 0 THEN r ELSE -r END) - 1",
    }[shape]
    return f"SELECT CAST({a} AS BIGINT) AS arrival, CAST(r AS BIGINT) AS key FROM ({r})"
