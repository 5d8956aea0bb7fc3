"""Expected run lengths by input shape, and the gap of a sorted array as a pure expression."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def expected_runs(shape: str, method: str, n: int, m: int, sections: int = 50) -> float:
    """Runs that theory predicts for n records, memory m; alternating sections have n / sections records."""
    k = n / sections
    if method == "dual_heap":
        return {"sorted": 1, "reverse": 1, "alternating": sections, "random": n / (2 * m)}[shape]
    if shape == "alternating":  # pairs of a rising and a falling section of k records each
        return sections / 2 * (1 + int(k / m - 0.5))
    return {"sorted": 1, "reverse": -(-n // m), "random": n / (2 * m)}[shape]


def expected_average(shape: str, method: str, n: int, m: int, sections: int = 50) -> float:
    """Average run length in records."""
    return n / expected_runs(shape, method, n, m, sections)


def alternating_average(k: Column, m: Column) -> Column:
    """Average run length of one heap over alternating sections of k records with memory m, m below k."""
    return 2 * k / (1 + F.floor(k / m - F.lit(0.5)))


def widest_gap(values: Column) -> Column:
    """Struct (lo, hi) of the widest difference between neighbours of an array, the lowest of equals."""
    v = F.array_sort(values)
    gaps = F.zip_with(F.slice(v, F.lit(1), F.greatest(F.size(v) - 1, F.lit(0))), F.slice(v, F.lit(2), F.greatest(F.size(v) - 1, F.lit(0))), lambda a, b: F.struct((b - a).alias("width"), (-a).alias("lower"), a.alias("lo"), b.alias("hi")))
    best = F.array_max(gaps)
    return F.struct(best["lo"].alias("lo"), best["hi"].alias("hi"))
