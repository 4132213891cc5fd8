"""Significance of a series: one outstanding member (first or last), a trend, and further types.

All tests work on the long form: key columns of the series, a position (integer) and a value. Built-in tests are sums
over rows ranked in their series, closed forms thereafter.

first/last: values in order, position r from 1; the values after the first are fitted by a * r^-beta (least squares
through the origin), the residual of the first one is compared with the normal distribution of the others' residuals;
significance is 1 - p. 'last' mirrors the values. At least four values; no spread in the residuals decides by sign.
trend: least-squares slope over positions; p is the logistic tail of |slope|, significance r^2 * (1 - p); at least three values,
a constant series scores 0.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import lru_cache

import pandas as pd
from pyspark import SparkContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cubefind.functions.stats import SLOPE_LOCATION, SLOPE_SCALE, logistic_tail, normal_cdf, student_as_normal
from cubefind.operators.steps import rank_in_ranges

BETA = 0.7
TYPES = ("first", "last", "trend")
#: Relative variance under which values count as without spread.
FLAT = 1e-12


def series_sums(rows: DataFrame, key: list[str], beta: float = BETA, split: bool = False) -> DataFrame:
    """One row per key: the sums all built-in tests need. rows: key, member (position), value (null: not in the series),
    m (weight measure of the member; may be absent). split: the series are too long for one task each."""
    live = F.col("value").isNotNull()
    if split:
        whole = rows.groupBy(*key).agg(F.count("value").alias("n"))
        rows = rank_in_ranges(rows.withColumnRenamed("member", "position"), key, "r", False).withColumnRenamed("position", "member").join(F.broadcast(whole), key)
    else:
        w = W.partitionBy(*key)
        rows = rows.withColumn("r", F.row_number().over(w.orderBy(F.col("value").desc_nulls_last(), "member")))
        rows = rows.withColumn("n", F.count("value").over(w))
    down = F.pow(F.col("r").cast("double"), F.lit(-beta))
    up = F.pow((F.col("n") - F.col("r") + 1).cast("double"), F.lit(-beta))
    x, t = F.col("value"), F.col("member").cast("double")
    after_first, before_last = live & (F.col("r") > 1), live & (F.col("r") < F.col("n"))
    add = lambda cond, e, name: F.sum(F.when(cond, e).otherwise(0.0)).alias(name)
    return rows.groupBy(*key).agg(
        *([F.sum("m").alias("m")] if "m" in rows.columns else []), F.max("n").alias("n"),
        F.max(F.when(live & (F.col("r") == 1), x)).alias("top"), F.max(F.when(live & (F.col("r") == F.col("n")), x)).alias("low"),
        F.max(F.when(live & (F.col("r") == 1), F.col("member"))).alias("top_at"), F.max(F.when(live & (F.col("r") == F.col("n")), F.col("member"))).alias("low_at"),
        add(live, x, "sx"), add(live, x * x, "sxx"), add(live, t, "st"), add(live, t * t, "stt"), add(live, t * x, "stx"), add(live, F.abs(x), "sa"),
        add(after_first, x * down, "fxz"), add(after_first, down * down, "fzz"), add(after_first, down, "fz"),
        add(before_last, -x * up, "lxz"), add(before_last, up * up, "lzz"), add(before_last, up, "lz"),
    )


def sig_point(side: str, tail: str = "normal", min_fit: float | None = None) -> Column:
    """From series_sums. tail 'normal', or 'predictive': Student's distribution with the spread of a new observation."""
    first = side == "first"
    top = F.col("top") if first else -F.col("low")
    sx = (F.col("sx") if first else -F.col("sx")) - top
    sxx = F.col("sxx") - top * top
    xz, zz, z = (F.col(k) for k in (("fxz", "fzz", "fz") if first else ("lxz", "lzz", "lz")))
    m = (F.col("n") - 1).cast("double")
    a = xz / zz
    mean = (sx - a * z) / m
    squares = sxx - 2 * a * xz + a * a * zz
    variance = (squares - m * mean * mean) / (m - 1)
    flat = variance <= FLAT * sxx / m
    gap = top - a - mean
    if tail == "predictive":
        score = normal_cdf(student_as_normal(gap / F.sqrt(variance * (1 + 1 / zz)), m - 1))
    else:
        score = normal_cdf(gap / F.sqrt(variance))
    out = F.when(flat, F.when(gap > FLAT * F.abs(top), F.lit(1.0)).otherwise(0.0)).otherwise(score)
    if min_fit is not None:
        out = F.when(1 - squares / F.greatest(sxx - sx * sx / m, F.lit(1e-300)) >= min_fit, out).otherwise(0.0)
    return F.when(F.col("n") >= 4, out).otherwise(F.lit(0.0))


def slope_parts() -> tuple[Column, Column]:
    """(slope, r^2) from series_sums."""
    n = F.col("n").cast("double")
    tt = F.col("stt") - F.col("st") * F.col("st") / n
    tx = F.col("stx") - F.col("st") * F.col("sx") / n
    xx = F.col("sxx") - F.col("sx") * F.col("sx") / n
    ok = (F.col("n") >= 3) & (xx > FLAT * F.col("sxx"))
    return F.when(ok, tx / tt).otherwise(0.0), F.when(ok, F.least(tx * tx / (tt * xx), F.lit(1.0))).otherwise(0.0)


def sig_shape(location: float = SLOPE_LOCATION, scale: float = SLOPE_SCALE, slope_scale: str = "raw") -> Column:
    slope, fit = slope_parts()
    if slope_scale == "relative":
        slope = F.when(F.col("sa") > 0, slope / (F.col("sa") / F.col("n"))).otherwise(0.0)
    return fit * (1 - logistic_tail(F.abs(slope), location, scale))


@lru_cache(maxsize=16)
def _cases(gateway, types: tuple[str, ...], tail: str, slope_scale: str, min_fit: float | None) -> list[Column]:
    """A struct a type. Hundreds of calls to the JVM (the gateway), which every wave of a search would make anew."""
    slope, _ = slope_parts()
    cases = []
    for t in types:
        if t in ("first", "last"):
            cases.append(F.struct(F.lit(t).alias("type"), F.lit("high" if t == "first" else "low").alias("direction"), F.col("top_at" if t == "first" else "low_at").alias("subject"), sig_point(t, tail, min_fit).alias("significance")))
        elif t == "trend":
            cases.append(F.struct(F.lit(t).alias("type"), F.when(slope < 0, "falling").otherwise("rising").alias("direction"), F.lit(0).alias("subject"), sig_shape(slope_scale=slope_scale).alias("significance")))
    return cases


def findings_of(sums: DataFrame, key: list[str], ordinal_axes: list[int], types: tuple[str, ...] = TYPES, tail: str = "normal", slope_scale: str = "raw", min_fit: float | None = None) -> DataFrame:
    """key, m, type, direction, subject (member code, 0 for a trend), significance: a row per type that applies."""
    cases = _cases(SparkContext._gateway, tuple(types), tail, slope_scale, min_fit)
    carried = [*key, *(["m"] if "m" in sums.columns else []), "n"]
    wide = sums.select(*carried, F.explode(F.array(*cases)).alias("f")).select(*carried, "f.*")
    least = F.when(F.col("type") == "trend", 3).otherwise(4)
    on_axis = (F.col("type") != "trend") | F.col("axis").isin(ordinal_axes) if ordinal_axes else F.col("type") != "trend"
    return wide.where((F.col("n") >= least) & on_axis).drop("n")


def sig_point_loglog(rows: DataFrame, key: list[str]) -> DataFrame:
    """key, significance: the 'first' test with the exponent fitted on logarithms, for series of positive values only."""
    w = W.partitionBy(*key)
    live = rows.where("value is not null").withColumn("r", F.row_number().over(w.orderBy(F.desc("value"), "member")))
    good = live.withColumn("n", F.count("*").over(w)).withColumn("least", F.min("value").over(w)).where("n >= 4 and least > 0")
    rest = F.col("r") > 1
    ly, lr = F.when(rest, F.log("value")), F.when(rest, F.log(F.col("r").cast("double")))
    good = good.withColumn("b", F.regr_slope(ly, lr).over(w)).withColumn("a", F.regr_intercept(ly, lr).over(w))
    good = good.withColumn("e", F.col("value") - F.exp(F.col("a") + F.col("b") * F.log(F.col("r").cast("double"))))
    agg = good.groupBy(*key).agg(F.max(F.when(~rest, F.col("e"))).alias("gap"), F.avg(F.when(rest, F.col("e"))).alias("mu"), F.stddev_samp(F.when(rest, F.col("e"))).alias("sd"), F.max("value").alias("top"))
    flat = F.col("sd") <= 1e-9 * F.col("top")
    return agg.select(*key, F.when(flat, (F.col("gap") > 1e-9 * F.col("top")).cast("double")).otherwise(normal_cdf((F.col("gap") - F.col("mu")) / F.col("sd"))).alias("significance"))


def sig_correlation(rows: DataFrame, key: list[str], pair: str) -> DataFrame:
    """Correlation of every two series that share key and differ in `pair`: key, a, b, r, significance (r^2). Positions are
    matched by an equi-join, so only pairs within one key meet."""
    left = rows.where("value is not null").select(*key, F.col(pair).alias("a"), "member", F.col("value").alias("x"))
    right = rows.where("value is not null").select(*key, F.col(pair).alias("b"), "member", F.col("value").alias("y"))
    both = left.join(right, [*key, "member"]).where("a < b")
    sums = both.groupBy(*key, "a", "b").agg(F.count("*").alias("n"), F.corr("x", "y").alias("r"))
    return sums.where("n >= 3").select(*key, "a", "b", "n", F.coalesce("r", F.lit(0.0)).alias("r"), F.coalesce(F.col("r") * F.col("r"), F.lit(0.0)).alias("significance"))


def sig_season(rows: DataFrame, key: list[str], period: int) -> DataFrame:
    """Autocorrelation at a lag of `period` positions: key, r, significance (positive part of r)."""
    live = rows.where("value is not null").select(*key, "member", "value")
    late = live.select(*key, (F.col("member") - period).alias("member"), F.col("value").alias("later"))
    sums = live.join(late, [*key, "member"]).groupBy(*key).agg(F.count("*").alias("n"), F.corr("value", "later").alias("r"))
    return sums.where("n >= 3").select(*key, "n", F.coalesce("r", F.lit(0.0)).alias("r"), F.greatest(F.coalesce("r", F.lit(0.0)), F.lit(0.0)).alias("significance"))


TESTS: dict[str, tuple[Callable[[pd.DataFrame], float], bool]] = {}


def register_type(name: str, test: Callable[[pd.DataFrame], float], needs_ordinal: bool = False) -> None:
    """A type of the analyst's own: test gets one series (member, value, in member order), returns a significance in [0, 1]."""
    TESTS[name] = (test, needs_ordinal)


def findings_of_type(rows: DataFrame, key: list[str], name: str, ordinal_axes: list[int]) -> DataFrame:
    """key, type, direction, subject, significance by a registered test. A series is the members of one peer set."""
    test, needs_ordinal = TESTS[name]
    use = rows.where(F.col("axis").isin(ordinal_axes)) if needs_ordinal else rows
    types = {f.name: f.dataType.simpleString() for f in rows.schema}
    schema = ", ".join([*(f"{k} {types[k]}" for k in key), "type string, direction string, subject int, significance double"])

    def run(df: pd.DataFrame) -> pd.DataFrame:
        live = df[df["value"].notna()].sort_values("member")
        if live.empty:
            return pd.DataFrame(columns=[*key, "type", "direction", "subject", "significance"])
        head = {k: [df[k].iloc[0]] for k in key}
        return pd.DataFrame(head | {"type": [name], "direction": ["-"], "subject": [0], "significance": [min(1.0, max(0.0, float(test(live[["member", "value"]]))))]})

    return use.groupBy(*key).applyInPandas(run, schema)
