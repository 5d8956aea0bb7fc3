"""Input shapes: the order in which ranked records arrive.

The table forms rank the rows of a table by ranges of keys and keep them as files, so they serve tests and
experiments on the given tables. `scaled` makes the same shapes of any size without a shuffle.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.folders import stored

#: With the price in cents these tell all rows of lineitem apart.
IDS = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
SHAPES = ("sorted", "reverse", "alternating", "random", "mixed", "mixed_crossing", "mixed_diverging")


def of_rank(shape: str, r: Column, n: Column | int, sections: int = 50) -> Column:
    """Arrival of the record of rank r among n, for the shapes with a closed form."""
    n = F.lit(n).cast("long") if isinstance(n, int) else n
    half = F.ceil(n / 2).cast("long")
    if shape == "sorted":
        return r
    if shape == "reverse":
        return n - 1 - r
    if shape == "mixed":  # rising lower half in even slots, falling upper half in odd ones
        return F.when(r < half, 2 * r).otherwise(2 * (n - 1 - r) + 1)
    if shape == "mixed_diverging":
        return n - 1 - of_rank("mixed", r, n)
    if shape == "mixed_crossing":
        return F.when(r % 2 == 0, r).otherwise(2 * F.floor(n / 2).cast("long") - r)
    if shape == "alternating":  # section s holds every S-th rank, odd sections falling
        s, q = r % sections, F.floor(r / sections).cast("long")
        size = lambda k: F.floor((n - 1 - k) / sections).cast("long") + 1
        full, extra = F.floor(n / sections).cast("long"), n % sections
        before = s * full + F.least(s, extra)
        return before + F.when(s % 2 == 0, q).otherwise(size(s) - 1 - q)
    raise ValueError(f"no closed form for {shape!r}")


def digest(*columns: str | Column) -> Column:
    return F.md5(F.concat_ws("|", *[F.col(c).cast("string") if isinstance(c, str) else c.cast("string") for c in columns]).cast("binary"))


def digest_int(d: Column, below: int) -> Column:
    """An integer under `below` from the first eight hexadecimal digits."""
    return F.conv(F.substring(d, 1, 8), 16, 10).cast("long") % below


def placed(df: DataFrame, by: list[str | Column], name: str, keep: Callable[[DataFrame], DataFrame] = stored) -> DataFrame:
    """df with each row's place from 0 in the order of `by`, which has to tell all rows apart.

    Ranges are sorted apart and kept as files; what ranges before hold gives each its first place. `keep` makes
    the files.
    """
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = df.repartitionByRange(n, *by).sortWithinPartitions(*by)
    rows = keep(rows.select("*", F.spark_partition_id().alias("__part"), (F.monotonically_increasing_id() % (1 << 33)).alias("__nth")))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # over one row per range
    starts = rows.groupBy("__part").agg(F.count(F.lit(1)).alias("__n")).select("__part", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__start"))
    return rows.join(F.broadcast(starts), "__part").withColumn(name, F.col("__start") + F.col("__nth")).drop("__part", "__nth", "__start")


def arranged(df: DataFrame, ids: list[str], shape: str, sections: int = 50) -> DataFrame:
    """df, whose ranks are r, with the arrival of the shape."""
    if shape == "random":
        return placed(df, [digest(*ids), *ids], "arrival")
    n = F.broadcast(df.agg(F.count(F.lit(1)).alias("n")))
    return df.crossJoin(n).withColumn("arrival", of_rank(shape, F.col("r"), F.col("n"), sections).cast("long")).drop("n")


def noisy(r: Column, n: Column | int, d: Column, amplitude: int = 1000, top: int = 10**9) -> Column:
    """Keys over 1..top in the order of ranks, displaced by up to `amplitude`."""
    n = F.lit(n) if isinstance(n, int) else n
    return (1 + F.floor(r * (top - 1) / n) + digest_int(d, amplitude) + 1).cast("long")


def scaled(spark: SparkSession, shape: str, n: int, partitions: int | None = None, sections: int = 50, amplitude: int = 0) -> DataFrame:
    """(sorter_id, arrival, key) of a shape with n records in all, split evenly over independent streams.

    Every stream has the shape by itself; closed forms only, so there is no shuffle at any size.
    """
    parts = partitions or spark.sparkContext.defaultParallelism
    size = -(-n // parts)
    rows = spark.range(0, n, 1, parts).select((F.col("id") / size).cast("int").alias("sorter_id"), (F.col("id") % size).alias("arrival"))
    own = F.least(F.lit(size), F.lit(n) - F.col("sorter_id").cast("long") * size)
    a = F.col("arrival")
    key = {
        "sorted": a,
        "reverse": own - 1 - a,
        "mixed": F.when(a % 2 == 0, a / 2).otherwise(own - 1 - (a - 1) / 2),
        "mixed_crossing": F.when(a % 2 == 0, a).otherwise(2 * F.floor(own / 2) - a),
        "mixed_diverging": F.when((own - 1 - a) % 2 == 0, (own - 1 - a) / 2).otherwise(own - 1 - (own - 2 - a) / 2),
        "alternating": F.when(F.floor(a * sections / own) % 2 == 0, (a * sections) % own).otherwise(own - (a * sections) % own),
        "random": F.pmod(F.xxhash64("sorter_id", "arrival"), F.lit(10**9)),
    }[shape].cast("long")
    if amplitude:
        key = key + F.pmod(F.xxhash64("arrival", "sorter_id"), F.lit(amplitude))
    return rows.withColumn("key", key)


def concatenated(parts: list[DataFrame]) -> DataFrame:
    """(arrival, key) of shapes that come one after the other; arrivals of each part count from 0."""
    rows = start = None
    for part in parts:
        sized = part.agg(F.coalesce(F.max("arrival") + 1, F.lit(0)).alias("__n"))
        start = sized.select(F.lit(0).cast("long").alias("__start")) if start is None else start
        moved = part.crossJoin(F.broadcast(start)).select((F.col("arrival") + F.col("__start")).alias("arrival"), "key")
        rows = moved if rows is None else rows.unionByName(moved)
        start = start.crossJoin(sized).select((F.col("__start") + F.col("__n")).alias("__start"))
    return rows


def worked15(spark: SparkSession) -> DataFrame:
    """The fifteen keys of the worked example, in order of arrival."""
    keys = [40, 50, 39, 51, 38, 52, 37, 53, 36, 54, 35, 44, 55, 34, 56]
    return spark.createDataFrame(list(enumerate(keys)), "arrival long, key long")
