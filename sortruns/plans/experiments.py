"""The evaluation: run lengths over factor grids, time against memory, input size, sections and fan-in.

All cells of a run-length grid run as one job, a task per cell; cells of one input read the same stored stream.
"""

from __future__ import annotations

import itertools
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import PLACEMENTS, RELEASES, RunConfig, named
from ..functions.arrival import IDS, digest, of_rank, placed, scaled
from ..functions.keys import cents
from ..operators.generate import generate_runs
from ..operators.measures import n_runs_of, speedup, timed
from ..operators.merge import consecutive, merge_level, merge_level_files, write_pass
from ..sources.folders import scratch, shuffles_cleared, stored
from ..sources.streams import stored_streams, write_stream

INPUTS = ("sorted", "reverse", "alternating", "random", "mixed")
Cell = tuple[dict, RunConfig, str, str]  # labels, configuration, method, input
#: Records in a file of runs: one stream is written by one task, and a pass reads its files by several.
FILE = 100_000
#: No dictionary of numbers that hardly repeat.
PLAIN = {f"parquet.enable.dictionary#{c}": "false" for c in ("seg_pos", "key", "arrival")}


def cells_of(memory: int, setups=("both", "lookahead", "gap"), shares=(0.002, 0.02, 0.2), placements=("random", "mean"), releases=("random",), inputs=INPUTS, reps=1) -> list[Cell]:
    out = []
    for setup, share, placement, release, shape, rep in itertools.product(setups, shares, placements, releases, inputs, range(reps)):
        labels = {"setup": setup, "share": share, "placement": placement, "release": release, "input": shape, "rep": rep}
        out.append((labels, RunConfig(memory, setup, share, placement=placement, release=release, seed=42 + rep), "dual_heap", shape))
    return out


def named_cells(memory: int) -> list[Cell]:
    """The baseline and the three named configurations over the five inputs."""
    out = []
    for shape in INPUTS:
        for name in ("baseline", "cfg1", "cfg2", "cfg3"):
            cfg = RunConfig(memory) if name == "baseline" else named(name, memory)
            labels = {"setup": name, "share": cfg.buffer_share, "placement": cfg.placement, "release": cfg.release, "input": shape, "rep": 0}
            out.append((labels, cfg, "single_heap" if name == "baseline" else "dual_heap", shape))
    return out


def _streams(lineitem: DataFrame, cells: list[Cell], sections: int, noise_ranks: float, folder: str) -> None:
    """The stream of each input and repetition of the cells, written once for all of them."""
    spark, wanted = lineitem.sparkSession, sorted({(c[3], c[0]["rep"]) for c in cells})
    noise = {f"noise_{rep}": F.conv(F.substring(digest(digest(*IDS), F.lit(rep)), 1, 8), 16, 10).cast("long") for rep in {rep for _, rep in wanted}}

    def kept(rows: DataFrame, where: str) -> DataFrame:
        rows.write.option("compression", "zstd").parquet(where)
        return spark.read.schema(rows.schema).parquet(where)

    with scratch(spark) as early:
        ranks = placed(lineitem.select(*IDS, cents("l_extendedprice").alias("price")), ["price", *IDS], "r", lambda rows: kept(rows, f"{early}/ranks"))
        n = max(1, ranks.count())
        ranks = placed(ranks, [digest(*IDS, "price"), *IDS, "price"], "shuffled", lambda rows: kept(rows.withColumns(noise).drop(*IDS, "price"), f"{folder}/ranks"))
    spread = F.greatest(F.lit(1), (F.lit(noise_ranks * 10**9) / F.lit(n)).cast("long"))

    def write(stream: tuple[str, int]) -> None:
        shape, rep = stream
        key = (1 + F.floor(F.col("r") * (10**9 - 1) / F.lit(n)) + F.col(f"noise_{rep}") % spread + 1).cast("long")
        if shape == "random":
            arrival = F.col("shuffled") if rep == 0 else F.pmod(F.xxhash64("shuffled", F.lit(rep)), F.lit(1 << 40))
        else:
            arrival = of_rank(shape, F.col("r"), n, sections)
        write_stream(ranks.select(arrival.cast("long").alias("arrival"), key.alias("key")), f"{folder}/{shape}-{rep}")

    with ThreadPoolExecutor(2) as pool:  # one shuffles while the other writes; more would only hold more on disk
        list(pool.map(inheritable_thread_target(spark)(write), wanted))


def observe(lineitem: DataFrame, memory: int, sections: int, cells: list[Cell], noise_ranks: float | None = None) -> DataFrame:
    """OBS rows: runs and average relative run length of each cell over lineitem's price ranks, with noise.

    Noise displaces keys by up to `noise_ranks` neighbours, a hundredth of the memory if not given. On
    few records a fixed amplitude would be less than the step between keys, and disturb nothing.
    """
    spark = lineitem.sparkSession
    grid = spark.createDataFrame([(i, *c[0].values()) for i, c in enumerate(cells)], "sorter_id int, setup string, share double, placement string, release string, input string, rep int")
    with scratch(spark) as folder, shuffles_cleared(spark):
        _streams(lineitem, cells, sections, memory / 100 if noise_ranks is None else noise_ranks, folder)
        names, read = stored_streams(spark, [f"{folder}/{c[3]}-{c[0]['rep']}" for c in cells])
        runs = generate_runs(names, cells[0][1], configs={i: (c[1], c[2]) for i, c in enumerate(cells)}, counts=True, read=read)
        got = stored(n_runs_of(runs)).join(F.broadcast(grid), "sorter_id")
    one = F.col("n_runs") == 1
    length = F.when(~one, F.round(F.col("n_records") / (F.col("n_runs") * memory), 6))
    return got.select("setup", "share", "placement", "release", "input", "rep", F.col("n_records").alias("n"), F.lit(memory).alias("m"), F.col("n_runs").alias("runs"), length.alias("avg_run_len_rel"), one.alias("unbounded"))


def heuristics(lineitem: DataFrame, memory: int, reps: int = 3) -> DataFrame:
    """All placement and release rules on the inputs whose run length varies."""
    return observe(lineitem, memory, 10, cells_of(memory, ("both",), (0.02,), PLACEMENTS, RELEASES, ("random", "mixed"), reps))


def merge_passes(runs: DataFrame, fan_in: int, folder: str) -> tuple[DataFrame, int, int]:
    """All runs merged to one with bounded fan-in, the number of runs, and the passes that were executed.

    Every pass reads the files of the one before and writes its own into the folder. Later passes take files as wholes.
    """
    rows, count = consecutive(runs)
    spark, left, passes = runs.sparkSession, count, 0
    while left > 1:
        write_pass(merge_level_files(spark, f"{folder}/pass-{passes}", fan_in) if passes else merge_level(rows, fan_in), f"{folder}/pass-{passes + 1}")
        left, passes = -(-left // fan_in), passes + 1
    return (spark.read.parquet(f"{folder}/pass-{passes}") if passes else rows), count, passes


def time_sorts(rows: DataFrame, labels: dict, n: int, memories: list[int], folder: str, fan_in: int = 10, batch: float = 0.0, presplit: bool = False) -> list[dict]:
    """Seconds of run generation and of the whole sort for both methods, next to Spark's own sort.

    Runs are written once; the whole sort is that and the passes of the merge tree over files, all executed. Records
    leave in batches of a share of the memory where `batch` is given. The folder has to be a shared one.

    The runs of one stream come from one task, so where there is one stream as many are generated side by side as
    fill half of the cores; the passes, which take all cores, follow one after the other.
    """
    spark, native = rows.sparkSession, timed(rows.orderBy("key"))
    cells = list(itertools.product(memories, ("single_heap", "dual_heap")))

    def generated(cell: tuple[int, str]) -> float:
        m, method = cell
        runs = generate_runs(rows, named("cfg3", m, release_batch=max(1, round(m * batch))), method, presplit=presplit)
        began = time.perf_counter()
        runs.write.options(**PLAIN).option("maxRecordsPerFile", FILE).parquet(f"{folder}/{n}-{m}-{method}/runs")
        return time.perf_counter() - began

    def merged(cell: tuple[int, str], generation: float) -> dict:
        m, method = cell
        own = f"{folder}/{n}-{m}-{method}"
        began = time.perf_counter()
        _, count, passes = merge_passes(spark.read.parquet(f"{own}/runs"), fan_in, own)
        total = generation + time.perf_counter() - began
        return labels | {"n": n, "m": m, "method": method, "runs": count, "avg_run_len_rel": n / count / m, "passes": passes, "run_generation_s": generation, "total_s": total, "native_s": native, "records_per_s": n / total}

    if presplit or "sorter_id" in rows.columns:  # streams of a sort fill the cores themselves
        out = [merged(cell, generated(cell)) for cell in cells]
    else:
        with ThreadPoolExecutor(max(1, spark.sparkContext.defaultParallelism // 2)) as pool:
            times = list(pool.map(inheritable_thread_target(spark)(generated), cells))
        out = list(map(merged, cells, times))
    for base, own in zip(out[::2], out[1::2], strict=True):
        base["speedup"], own["speedup"] = 1.0, speedup(base["total_s"], own["total_s"])
    return out


def time_grid(spark: SparkSession, shape: str, sizes: list[int], memories: list[int], folder: str, sections: int = 50, fan_in: int = 10, partitions: int = 8, batch: float = 0.0) -> list[dict]:
    """time_sorts over synthetic streams of a shape."""
    return [r for n in sizes for r in time_sorts(scaled(spark, shape, n, partitions, sections), {"shape": shape, "sections": sections}, n, memories, f"{folder}/{shape}-{sections}-{batch}", fan_in, batch, presplit=True)]
