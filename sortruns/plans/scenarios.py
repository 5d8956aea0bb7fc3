"""Where the input shapes come from: sorts above other operators whose output has an order of its own."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import RunConfig, named
from ..operators.generate import generate_runs
from ..operators.merge import concat_merge, merge_join, range_merge


def sorted_by_runs(df: DataFrame, memory: int, partitions: int = 8) -> DataFrame:
    """df (arrival, key, ...) through the two-heap method and one merge by key range."""
    payload = [c for c in df.columns if c not in ("arrival", "key", "sorter_id")]
    return range_merge(generate_runs(df, named("cfg3", memory), payload=payload), partitions)


def anticorrelated(events: DataFrame, memory: int) -> DataFrame:
    """ORDER BY a column that falls along the index the table is read by."""
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    newest = events.agg(F.max(t).alias("newest"))
    rows = events.crossJoin(F.broadcast(newest)).select(F.col("event_id").alias("arrival"), (F.col("newest") - t).alias("key"))
    return sorted_by_runs(rows, memory)


def two_merge_joins(orders: DataFrame, customer: DataFrame, memory: int) -> DataFrame:
    """The second merge join needs its input by an attribute that falls along the first one's output."""
    first = orders.join(customer.hint("merge"), orders["o_custkey"] == customer["c_custkey"])
    rows = first.select("o_orderkey", "c_custkey", F.col("o_orderkey").alias("arrival"), (-F.col("o_orderkey")).alias("key"))
    return sorted_by_runs(rows, memory)


def union_of_joins(orders: DataFrame, lineitem: DataFrame, memory: int) -> DataFrame:
    """Two merge joins that emit opposite orders, read alternately by one sort."""
    joined = orders.join(lineitem.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("lines")), F.col("o_orderkey") == F.col("l_orderkey"))
    most = orders.agg(F.max("o_orderkey").alias("most"))
    up = joined.select((2 * F.col("o_orderkey")).alias("arrival"), F.col("o_orderkey").alias("key"), "lines")
    down = joined.crossJoin(F.broadcast(most)).select((2 * (F.col("most") - F.col("o_orderkey")) + 1).alias("arrival"), (F.col("o_orderkey") + F.col("most") + 1).alias("key"), "lines")
    return sorted_by_runs(up.unionByName(down), memory)


def presorted(conversations: DataFrame, memory: int) -> DataFrame:
    """Input that an earlier operator has sorted already: one run, nothing to merge."""
    rows = conversations.select((F.col("conv_id") * 1000 + F.col("turn")).alias("key"), (F.col("conv_id") * 1000 + F.col("turn")).alias("arrival"))
    return concat_merge(generate_runs(rows, RunConfig(memory, "lookahead"), "single_heap"))


def hierarchical(conversations: DataFrame, memory: int) -> DataFrame:
    """Children in order inside their parents: the key is the path of keys."""
    rows = conversations.select(F.concat_ws("/", F.lpad(F.col("conv_id").cast("string"), 10, "0"), F.lpad((999 - F.col("turn")).cast("string"), 5, "0")).alias("key"), (F.col("conv_id") * 1000 + F.col("turn")).alias("arrival"), "conv_id", "turn")
    return sorted_by_runs_text(rows, memory)


def sorted_by_runs_text(df: DataFrame, memory: int, partitions: int = 8) -> DataFrame:
    """As sorted_by_runs, for text keys: the median rule needs no distances."""
    payload = [c for c in df.columns if c not in ("arrival", "key")]
    return range_merge(generate_runs(df, RunConfig(memory, placement="median"), payload=payload), partitions)


def join_by_runs(orders: DataFrame, lineitem: DataFrame, memory: int) -> DataFrame:
    """Both sides of a merge join through run generation, then joined by one merge of both sides' runs."""
    left = generate_runs(orders.select(F.col("o_custkey").alias("arrival"), F.col("o_orderkey").alias("key"), F.col("o_custkey").alias("custkey")), named("cfg3", memory), payload=["custkey"])
    lines = lineitem.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("lines"))
    right = generate_runs(lines.select(F.col("l_orderkey").alias("arrival"), F.col("l_orderkey").alias("key"), "lines"), named("cfg3", memory), payload=["lines"])
    return merge_join(left, right).withColumnRenamed("key", "o_orderkey").select("o_orderkey", "custkey", "lines")
