"""Analysis of variance, t-test and regression over observation tables.

Group sums come from one `cube` in Spark; only the factor levels' sums reach the driver. Tail
probabilities use the regularised incomplete beta function.
"""

from __future__ import annotations

import math
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def incomplete_beta(a: float, b: float, x: float) -> float:
    """Regularised incomplete beta function by its continued fraction (modified Lentz)."""
    if x <= 0 or x >= 1:
        return 0.0 if x <= 0 else 1.0
    if x > (a + 1) / (a + b + 2):
        return 1 - incomplete_beta(b, a, 1 - x)
    front = math.exp(a * math.log(x) + b * math.log1p(-x) + math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b)) / a
    tiny = 1e-300
    c, d, out = 1.0, 0.0, 1.0
    for i in range(500):
        j = i // 2
        term = 1.0 if i == 0 else (j * (b - j) * x / ((a + 2 * j - 1) * (a + 2 * j)) if i % 2 == 0 else -(a + j) * (a + b + j) * x / ((a + 2 * j) * (a + 2 * j + 1)))
        d = 1 / (1 + term * d or tiny)
        c = 1 + term / c or tiny
        out *= c * d
        if abs(1 - c * d) < 1e-14:
            break
    return front * (out - 1)


def f_tail(f: float, d1: float, d2: float) -> float:
    return 1.0 if f <= 0 else incomplete_beta(d2 / 2, d1 / 2, d2 / (d2 + d1 * f))


def t_tail(t: float, df: float) -> float:
    """Two-sided."""
    return incomplete_beta(df / 2, 0.5, df / (df + t * t))


def anova(obs: DataFrame, factors: list[str], response: str) -> DataFrame:
    """Source, ss, df, ms, f, p for each factor and pair of factors of a balanced design."""
    y = F.col(response).cast("double")
    rows = obs.where(y.isNotNull()).cube(*factors).agg(F.grouping_id().alias("g"), F.sum(y).alias("s"), F.sum(y * y).alias("q"), F.count(F.lit(1)).alias("n")).collect()
    bit = {f: 1 << (len(factors) - 1 - i) for i, f in enumerate(factors)}
    everything = sum(bit.values())
    total = next(r for r in rows if r["g"] == everything)
    correction = total["s"] ** 2 / total["n"]
    between = lambda fs: sum(r["s"] ** 2 / r["n"] for r in rows if r["g"] == everything - sum(bit[f] for f in fs)) - correction
    levels = {f: sum(r["g"] == everything - bit[f] for r in rows) for f in factors}
    terms = [((f,), between((f,)), levels[f] - 1) for f in factors]
    own = {t[0][0]: t[1] for t in terms}
    for a, b in combinations(factors, 2):
        terms.append(((a, b), between((a, b)) - own[a] - own[b], (levels[a] - 1) * (levels[b] - 1)))
    ss = total["q"] - correction
    rest, df = ss - sum(t[1] for t in terms), total["n"] - 1 - sum(t[2] for t in terms)
    ms = max(rest, 0.0) / df if df > 0 else None
    out = []
    for fs, s, d in terms:
        f = s / d / ms if ms and d else None
        out.append((":".join(fs), round(s, 6), d, round(s / d, 6) if d else None, round(f, 6) if f is not None else None, round(f_tail(f, d, df), 6) if f is not None else None))
    out += [("residual", round(rest, 6), df, round(ms, 6) if ms is not None else None, None, None), ("total", round(ss, 6), total["n"] - 1, None, None, None)]
    return obs.sparkSession.createDataFrame(out, "source string, ss double, df long, ms double, f double, p double")


def t_test(obs: DataFrame, by: str, response: str, alpha: float = 0.05) -> DataFrame:
    """Pooled and Welch two-sample tests of the two levels of `by`."""
    g = obs.where(F.col(response).isNotNull()).groupBy(by).agg(F.avg(response).alias("mean"), F.var_samp(response).alias("var"), F.count(F.lit(1)).alias("n")).orderBy(by).collect()
    if len(g) != 2:
        raise ValueError(f"{by} needs two levels, it has {len(g)}")
    a, b = g
    diff = a["mean"] - b["mean"]
    pooled = ((a["n"] - 1) * a["var"] + (b["n"] - 1) * b["var"]) / (a["n"] + b["n"] - 2)
    va, vb = a["var"] / a["n"], b["var"] / b["n"]
    out = []
    for kind, se, df in (("pooled", math.sqrt(pooled * (1 / a["n"] + 1 / b["n"])), a["n"] + b["n"] - 2), ("welch", math.sqrt(va + vb), (va + vb) ** 2 / (va**2 / (a["n"] - 1) + vb**2 / (b["n"] - 1)))):
        t = diff / se
        p = t_tail(t, df)
        out.append((kind, str(a[by]), str(b[by]), round(a["mean"], 6), round(b["mean"], 6), round(t, 6), round(float(df), 6), round(p, 6), p < alpha))
    return obs.sparkSession.createDataFrame(out, "test string, level_a string, level_b string, mean_a double, mean_b double, t double, df double, p double, rejected boolean")


def line_fit(obs: DataFrame, x: str, y: str) -> DataFrame:
    """Least squares y = slope * x + intercept, and r2."""
    return obs.agg(F.round(F.regr_slope(y, x), 6).alias("slope"), F.round(F.regr_intercept(y, x), 6).alias("intercept"), F.round(F.regr_r2(y, x), 6).alias("r2"), F.count(F.lit(1)).alias("n"))
