"""Empirical beta priors for failure rates of groups. DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LEAST_RHO, MOST_RHO = 0.001, 0.5


def strength(groups: DataFrame) -> DataFrame:
    """One row (p, kappa) from groups (n, x): overall rate and prior weight by the method of moments.

    rho, the share of variance that lies between groups, comes from the chi-square of the group rates against the
    pooled rate; kappa = 1 / rho - 1 trials. Without any trial p is 0.5; without spread rho stops at its bounds.
    """
    n, x = F.col("n").cast("double"), F.col("x").cast("double")
    a = groups.filter("n > 0").agg(F.sum("n").cast("double").alias("N"), F.sum("x").cast("double").alias("X"), F.sum(n * n).alias("N2"), F.sum(x * x / n).alias("XX"), F.count(F.lit(1)).cast("double").alias("G"))
    p = F.when(F.col("N") > 0, F.col("X") / F.col("N")).otherwise(F.lit(0.5))
    a = a.withColumn("p", p)
    q = (F.col("XX") - F.col("X") * F.col("X") / F.col("N")) / (F.col("p") * (1 - F.col("p")))
    room = F.col("N") - F.col("N2") / F.col("N") - (F.col("G") - 1)
    rho = F.when((F.col("N") > 0) & (F.col("p") > 0) & (F.col("p") < 1) & (room > 0), (q - (F.col("G") - 1)) / room).otherwise(F.lit(LEAST_RHO))
    rho = F.least(F.greatest(rho, F.lit(LEAST_RHO)), F.lit(MOST_RHO))
    return a.select("p", (1 / rho - 1).alias("kappa"))


def mean(n: Column, x: Column, prior: Column, kappa: Column) -> Column:
    return (x + kappa * prior) / (n + kappa)


def bound(n: Column, x: Column, prior: Column, kappa: Column, z: float) -> Column:
    """Posterior mean less z standard deviations of the beta posterior."""
    m = mean(n, x, prior, kappa)
    return m - F.lit(z) * F.sqrt(m * (1 - m) / (n + kappa + 1))


def strength_sql(groups: str) -> str:
    """The same prior for DuckDB."""
    return f"""SELECT p, 1/least(greatest(CASE WHEN N > 0 AND p > 0 AND p < 1 AND N - N2/N - (G - 1) > 0
        THEN ((XX - X*X/N)/(p*(1-p)) - (G - 1))/(N - N2/N - (G - 1)) ELSE {LEAST_RHO} END, {LEAST_RHO}), {MOST_RHO}) - 1 AS kappa
      FROM (SELECT *, CASE WHEN N > 0 THEN X/N ELSE 0.5 END AS p FROM (SELECT sum(n)::DOUBLE AS N, sum(x)::DOUBLE AS X, sum(n::DOUBLE*n) AS N2,
        sum(x::DOUBLE*x/n) AS XX, count(*)::DOUBLE AS G FROM {groups} WHERE n > 0))"""


def too_bad(p: Column, worse: float) -> Column:
    """Threshold from the pooled rate: `worse` times it, or half way to 1 where that is less."""
    return F.least(F.lit(float(worse)) * p, (1 + p) / 2)


def too_bad_sql(p: str, worse: float) -> str:
    return f"least({float(worse)}*{p}, (1+{p})/2)"
