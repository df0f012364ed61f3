"""Accuracy, effort and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def correct_wrong(found: DataFrame, truth: DataFrame, keys: list[str], by: list[str]) -> DataFrame:
    """Records right, wrong and missed for each group `by` (a subset of keys)."""
    f, t = found.select(*keys).distinct().withColumn("_f", F.lit(1)), truth.select(*keys).distinct().withColumn("_t", F.lit(1))
    both = f.join(t, keys, "full")
    return both.groupBy(*by).agg(
        F.count(F.when(F.col("_f").isNotNull() & F.col("_t").isNotNull(), 1)).alias("correct"),
        F.count(F.when(F.col("_t").isNull(), 1)).alias("wrong"),
        F.count(F.when(F.col("_f").isNull(), 1)).alias("missed"),
    )


def rates(counts: DataFrame) -> DataFrame:
    """precision, recall, soundness and completeness; a rate of nothing is null."""
    c, w, m = (F.col(x) for x in ("correct", "wrong", "missed"))
    return counts.withColumns({"precision": F.when(c + w > 0, c / (c + w)), "recall": F.when(c + m > 0, c / (c + m)), "sound": w == 0, "complete": m == 0})


def totals(counts: DataFrame) -> DataFrame:
    """Sums over all groups, their averages, and the rates of the sums."""
    s = counts.agg(*[F.sum(x).alias(x) for x in ("correct", "wrong", "missed")], *[F.avg(x).alias(f"avg_{x}") for x in ("correct", "wrong", "missed")])
    return rates(s)


def attempts(tries: DataFrame, by: list[str], limit: int = 5) -> DataFrame:
    """First attempt (column attempt, rates sound and complete) that succeeds within the limit; limit + 0 and solved false if none does."""
    ok = F.min(F.when(F.col("sound") & F.col("complete") & (F.col("attempt") <= limit), F.col("attempt")))
    return tries.groupBy(*by).agg(ok.alias("first")).select(*by, F.coalesce("first", F.lit(limit)).alias("attempts"), F.col("first").isNotNull().alias("solved"))


def effort(rows: DataFrame) -> DataFrame:
    """Mean and population deviation of every measure of a study (columns but `user`)."""
    names = [c for c in rows.columns if c != "user"]
    return rows.agg(*[f(c).alias(f"{n}_{c}") for c in names for n, f in (("mean", F.avg), ("sd", F.stddev_pop))])


def growth(timings: DataFrame, size: str, by: list[str]) -> DataFrame:
    """Slope of log seconds against log size: the exponent of growth."""
    return timings.where((F.col("seconds") > 0) & (F.col(size) > 0)).groupBy(*by).agg(F.regr_slope(F.log("seconds"), F.log(size)).alias("exponent"))


def bounds(sizes: DataFrame) -> DataFrame:
    """Worst-case orders of time and space for columns d and q: spatial and plain forms of the three fragments."""
    d, q = F.col("d").cast("double"), F.col("q").cast("double")
    return sizes.select(
        "d", "q", (d**2 * q).alias("time_core_spatial"), (d * q).alias("time_core_plain"), F.greatest(d**3 * q, d**2 * q**2).alias("time_middle_spatial"), (d**2 * q**2).alias("time_middle_plain"),
        (d**4 * q**2).alias("time_full_spatial"), (d**4 * q**2).alias("time_full_plain"), (d**2 * q).alias("space_core_spatial"), (d * q).alias("space_core_plain"), (d**2 * q**2).alias("space_middle_spatial"),
        (d * q**2).alias("space_middle_plain"), (d**2 * q**2).alias("space_full_spatial"), (d**2 * q**2).alias("space_full_plain"),
    )
