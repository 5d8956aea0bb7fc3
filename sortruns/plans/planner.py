"""Which run generator suits a stream: a probe of contiguous slices judges the order of its keys."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import RunConfig, named
from ..operators.generate import generate_runs
from ..operators.merge import concat_merge, range_merge
from ..operators.measures import order_profile


def probe(df: DataFrame, slices: int = 20, length: int = 200) -> dict[str, float]:
    """Shares of rising, falling and alternating steps in evenly spread slices of the streams.

    Slices are contiguous in arrival, so the probe reads `slices * length` records of the whole input's
    range; it decides a strategy only, never a result.
    """
    span = df.agg(F.max("arrival").alias("most")).first()["most"] or 0
    width = max(span // slices, 1)
    part = df.where(F.pmod("arrival", F.lit(width)) < length).withColumn("sorter_id", F.floor(F.col("arrival") / width).cast("int"))
    p = order_profile(part.select("sorter_id", "arrival", "key"))
    r = p.agg(F.sum("ups").alias("ups"), F.sum("downs").alias("downs"), F.sum("ties").alias("ties"), F.sum("n").alias("n"), F.avg(F.abs("correlation")).alias("trend")).first()
    steps = max((r["ups"] or 0) + (r["downs"] or 0) + (r["ties"] or 0), 1)
    return {"ups": (r["ups"] or 0) / steps, "downs": (r["downs"] or 0) / steps, "trend": r["trend"] or 0.0}


def choose_method(df: DataFrame, memory: int) -> tuple[str, RunConfig]:
    """natural for sorted input, the two-heap method for falling, mixed or sectioned input, native sort for
    random input. Falling and rising slices show as trend, interleaved trends as steps that alternate
    around two lines."""
    p = probe(df)
    if p["downs"] <= 0.01:
        return "natural", RunConfig(memory)
    if p["ups"] <= 0.01 or p["trend"] > 0.9:
        return "dual_heap", named("cfg3", memory)
    even = probe(df.where(F.col("arrival") % 2 == 0).withColumn("arrival", F.floor(F.col("arrival") / 2)))
    if even["downs"] <= 0.05 or even["ups"] <= 0.05:
        return "dual_heap", named("cfg2", memory)
    return "native", named("cfg1", memory)


def adaptive_sort(df: DataFrame, memory: int, partitions: int | None = None) -> tuple[DataFrame, str]:
    """Sorted rows with `pos`, and the method that was chosen."""
    method, cfg = choose_method(df, memory)
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if "sorter_id" not in df.columns:
        df = df.withColumn("sorter_id", F.lit(0))
    if method == "native":
        return range_merge(df.select("sorter_id", F.lit(0).alias("run_id"), "key", "arrival"), n), method
    runs = generate_runs(df, cfg, method)
    return (concat_merge(runs) if method == "natural" else range_merge(runs, n)), method


def pointer_sort(df: DataFrame, cfg: RunConfig, key: str, arrival: str, payload: list[str], method: str = "dual_heap") -> DataFrame:
    """Sort by key and pointer only, and join wide payload at the end by its arrival."""
    thin = df.select(F.lit(0).alias("sorter_id"), F.col(arrival).alias("arrival"), F.col(key).alias("key"))
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    order = range_merge(generate_runs(thin, cfg, method), n).select("pos", "key", "arrival")
    return order.join(df.select(F.col(arrival).alias("arrival"), *payload), "arrival")
