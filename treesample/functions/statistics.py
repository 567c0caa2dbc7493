"""Estimators' scalar formulas as Spark columns (all in double, null where they are undefined)."""

from __future__ import annotations

from statistics import NormalDist

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _double(x) -> Column:
    return (x if isinstance(x, Column) else F.lit(x)).cast("double")


def _product(i: Column, factor) -> Column:
    """factor(0) * ... * factor(i - 1); 1 for i = 0."""
    steps = F.when(i > 0, F.sequence(F.lit(0), i.cast("int") - 1)).otherwise(F.array().cast("array<int>"))
    return F.aggregate(steps, F.lit(1.0), lambda a, k: a * factor(k.cast("double")))


def binomial(n, i) -> Column:
    n = _double(n)
    return _product(i if isinstance(i, Column) else F.lit(i), lambda k: (n - k) / (k + 1))


def binomial_ratio(n, m, i) -> Column:
    """C(n, i) / C(m, i); null if i > m."""
    n, m = _double(n), _double(m)
    return _product(i if isinstance(i, Column) else F.lit(i), lambda k: F.try_divide(n - k, m - k))


def sample_variance(total: Column, squares: Column, k: Column) -> Column:
    """Variance of k values of which only the non-zero ones were summed; null if k < 2."""
    return F.when(k >= 2, F.greatest((squares - total * total / k) / (k - 1), F.lit(0.0)))


def variance_of_span(n, m, i, total: Column, squares: Column) -> Column:
    """Variance of the estimate from answers that span i subtrees; 0 if everything was drawn."""
    i = i if isinstance(i, Column) else F.lit(i)
    all_n, all_m = binomial(n, i), binomial(m, i)
    s2 = sample_variance(_double(total), _double(squares), all_m)
    return F.when((i == 0) | (all_n <= all_m), F.lit(0.0)).otherwise(F.try_divide(all_n * all_n * s2, all_m) * (1 - all_m / all_n))


def variance_simple(n, m, total: Column, squares: Column) -> Column:
    """The same for i = 1, written out."""
    n, m = _double(n), _double(m)
    s2 = sample_variance(_double(total), _double(squares), m)
    return F.when(n <= m, F.lit(0.0)).otherwise(n * n * s2 / m * (1 - m / n))


def z_value(p: float) -> float:
    """Two-sided standard normal quantile."""
    return NormalDist().inv_cdf((p + 1) / 2)


def interval_normal(est, var, p: float = 0.95) -> Column:
    half = z_value(p) * F.sqrt(_double(var))
    return F.struct((_double(est) - half).alias("lo"), _double(est).alias("est"), (_double(est) + half).alias("hi"))


def interval_bounded(est, a, b, m, n=None, p: float = 0.95, scale: str = "total") -> Column:
    """From the range [a, b] of the values of single subtrees. scale 'mean' is for their mean, 'total' for their
    sum over n subtrees."""
    import math

    half = (_double(b) - _double(a)) * F.sqrt(F.lit(math.log(2 / (1 - p))) / (2 * _double(m)))
    if scale == "total":
        half = half * _double(n)
    return F.struct((_double(est) - half).alias("lo"), _double(est).alias("est"), (_double(est) + half).alias("hi"))


def interval_bounded_strata(est, squares, p: float = 0.95) -> Column:
    """The same for groups drawn independently of each other; squares: the sum of (n * range)^2 / m over the groups."""
    import math

    half = F.sqrt(F.lit(math.log(2 / (1 - p)) / 2) * _double(squares))
    return F.struct((_double(est) - half).alias("lo"), _double(est).alias("est"), (_double(est) + half).alias("hi"))


def interval_chebyshev(est, var, p: float = 0.95) -> Column:
    half = F.sqrt(_double(var) / (1 - p))
    return F.struct((_double(est) - half).alias("lo"), _double(est).alias("est"), (_double(est) + half).alias("hi"))


def confidence_chebyshev(eps, var) -> Column:
    """Least probability that the error stays within eps."""
    return 1 - F.least(F.lit(1.0), _double(var) / (_double(eps) * _double(eps)))


def confidence_normal(eps: float, var: float) -> float:
    return 1.0 if var <= 0 else 2 * NormalDist().cdf(eps / var**0.5) - 1


def plan_sample_size(n: int, s2: float, eps: float, p: float = 0.95) -> int:
    """Smallest m whose normal interval is no wider than eps on each side, from a pilot's variance."""
    import math

    z = z_value(p)
    return min(n, max(1, math.ceil(n * n * s2 * z * z / (eps * eps + n * s2 * z * z))))


def relative_error(t, e) -> Column:
    """Absolute relative error in percent; null where the true value is 0."""
    return F.try_divide(100 * F.abs(_double(t) - _double(e)), _double(t))


def q_error(t, e) -> Column:
    t, e = _double(t), _double(e)
    return F.greatest(F.try_divide(t, e), F.try_divide(e, t))


def register_functions(spark: SparkSession) -> DataFrame:
    """SQL functions of the same formulas."""
    for text in (
        "binom_ratio(n DOUBLE, m DOUBLE, i INT) RETURNS DOUBLE RETURN aggregate(CASE WHEN i > 0 THEN sequence(0, i - 1) ELSE array() END, 1D, (a, k) -> a * try_divide(n - k, m - k))",
        "rel_error(t DOUBLE, e DOUBLE) RETURNS DOUBLE RETURN try_divide(100 * abs(t - e), t)",
        "q_error(t DOUBLE, e DOUBLE) RETURNS DOUBLE RETURN greatest(try_divide(t, e), try_divide(e, t))",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    return spark.sql("SELECT binom_ratio(4, 2, 1) AS two, rel_error(10, 9) AS ten")
