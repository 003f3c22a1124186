"""Sample sizes of the adaptive solver and of hill climbing; natural logarithms, own notation.

With L = ln C(n, k) and l' = l (1 + ln 2 / ln n), an estimation round i guesses x = n / 2^i and draws lambda' / x samples;
the lower bound LB it ends with gives lambda* / LB samples for the final selection.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession


def log_choose(n: int, k: int) -> float:
    return math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1)


def _ell(n: int, ell: float) -> float:
    return ell * (1 + math.log(2) / math.log(n))


def lambda_prime(n: int, k: int, eps: float, ell: float = 1.0) -> float:
    e = math.sqrt(2) * eps
    return (2 + 2 / 3 * e) * (log_choose(n, k) + _ell(n, ell) * math.log(n) + math.log(math.log2(n))) * n / e**2


def lambda_star(n: int, k: int, eps: float, ell: float = 1.0) -> float:
    share = 1 - 1 / math.e
    common = _ell(n, ell) * math.log(n) + math.log(2)
    a, b = math.sqrt(common), math.sqrt(share * (log_choose(n, k) + common))
    return 2 * n * (share * a + b) ** 2 / eps**2


def schedule(n: int, k: int, eps: float, ell: float = 1.0) -> list[tuple[int, float, int]]:
    """``(i, x, theta)`` of the estimation rounds; none for graphs too small to estimate on."""
    if n <= 3:
        return []
    lam = lambda_prime(n, min(k, n - 1), eps, ell)
    return [(i, n / 2**i, math.ceil(lam / (n / 2**i))) for i in range(1, max(int(math.log2(n)) - 1, 1) + 1)]


def lower_bound(n: int, fraction: float, x: float, eps: float) -> float | None:
    """The bound n F / (1 + e') when n F is large enough for the guess ``x``, else nothing."""
    e = math.sqrt(2) * eps
    return n * fraction / (1 + e) if n * fraction >= (1 + e) * x else None


def theta(n: int, k: int, eps: float, lb: float, ell: float = 1.0) -> int:
    return math.ceil(lambda_star(n, min(k, n - 1), eps, ell) / lb) if n > 2 else 1


def guarantee(eps: float) -> float:
    """The approximation factor 1 - 1/e - eps."""
    return 1 - 1 / math.e - eps


def hill_climb_runs(n: int, k: int, eps: float, opt: float, ell: float = 1.0) -> float:
    """Simulations that hill climbing needs for the same guarantee, for an optimum of ``opt``."""
    return (8 * k**2 + 2 * k * eps) * n * ((ell + 1) * math.log(n) + math.log(k)) / (eps**2 * opt)


def schedule_table(spark: SparkSession, n: int, k: int, eps: float) -> DataFrame:
    return spark.createDataFrame(schedule(n, k, eps), "i int, x double, theta long")
