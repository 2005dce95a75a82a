"""Statistical bounds behind the miners: plain numbers, and the same as columns.

``s`` is the minimum support, ``delta`` the reliability, ``n`` the arrivals so far and
L = ln(2/delta). All thresholds that decide a result are integers, worked out the same way everywhere.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Guards ceilings against products that are a hair above an integer.
HAIR = 1e-9


@dataclass(frozen=True)
class MiningParams:
    """Support, reliability and, for error-bounded miners, the error."""

    s: float
    delta: float = 0.1
    eps: float = 0.0

    def __post_init__(self) -> None:
        if not 0 < self.s < 1:
            raise ValueError("the support must be between 0 and 1")
        if not 0 < self.delta < 1:
            raise ValueError("the reliability must be between 0 and 1")
        if not 0 <= self.eps < self.s:
            raise ValueError("the error must be at least 0 and below the support")


def log_term(delta: float) -> float:
    return math.log(2 / delta)


def chernoff_tail(n: float, p: float, gamma: float) -> float:
    """Bound on the chance that n trials miss their mean n*p by n*p*gamma or more."""
    return 2 * math.exp(-n * p * gamma * gamma / 2)


def support_tail(n: float, s: float, eps: float) -> float:
    """The same for a share s missed by eps or more."""
    return chernoff_tail(n, s, eps / s)


def running_error(n: float, s: float, delta: float) -> float:
    return math.sqrt(2 * s * log_term(delta) / n)


def observations_for(s: float, eps: float, delta: float) -> float:
    return 2 * s * log_term(delta) / (eps * eps)


def pool_bound(s: float, delta: float) -> float:
    return (2 + 2 * log_term(delta)) / s


def pool_size(s: float, delta: float) -> int:
    """The pool bound as a whole number of entries."""
    return round(pool_bound(s, delta))


def pool_fixed_point(s: float, delta: float) -> float:
    """Exact root of n = 1 / (s - running error at n); the pool bound is a safe upper bound of it."""
    a = 1 + log_term(delta)
    return (a + math.sqrt(a * a - 1)) / s


def post_prune_bound(n: float, s: float, delta: float) -> float:
    """Entries that a prune at n arrivals can leave."""
    gap = s - running_error(n, s, delta)
    return math.inf if gap <= 0 else 1 / gap


def prune_floor(n: int, s: float, delta: float) -> int:
    """Least count that is still potentially frequent after n arrivals."""
    return max(0, math.ceil(s * n - math.sqrt(2 * s * log_term(delta) * n) - HAIR))


def floor_column(n: Column, s: float, delta: float) -> Column:
    n = n.cast("double")
    return F.greatest(F.lit(0), F.ceil(n * F.lit(s) - F.sqrt(F.lit(2 * s * log_term(delta)) * n) - F.lit(HAIR))).cast("long")


def floor_sql(n: str, s: float, delta: float) -> str:
    """The floor in SQL that Spark and DuckDB read alike."""
    of = f"CAST({n} AS DOUBLE)"
    c = 2 * s * log_term(delta)
    return f"CAST(greatest(0, ceil({of} * CAST({s!r} AS DOUBLE) - sqrt(CAST({c!r} AS DOUBLE) * {of}) - CAST({HAIR!r} AS DOUBLE))) AS BIGINT)"


def min_count(s: float, n: int) -> int:
    """Least count of a frequent pattern among n."""
    return math.ceil(s * n - HAIR)


def min_count_column(n: Column, s: float) -> Column:
    return F.ceil(n.cast("double") * F.lit(s) - F.lit(HAIR)).cast("long")


def min_count_sql(n: str, s: float) -> str:
    return f"CAST(ceil(CAST({n} AS DOUBLE) * CAST({s!r} AS DOUBLE) - CAST({HAIR!r} AS DOUBLE)) AS BIGINT)"


def eager_start(s: float, delta: float) -> float:
    """Arrivals after which the running error is below the support, so that something can be pruned."""
    return 2 * log_term(delta) / s


def delta_for_same_memory(eps: float) -> float:
    """Reliability at which ln(1/delta) equals 1/eps."""
    return math.exp(-1 / eps)


def naive_counters(m: int) -> int:
    return 2**m - 1


def prune_budget(n: int, s: float, delta: float) -> float:
    """Most prunes in n arrivals, with the loose and the safe divisor."""
    n0 = pool_bound(s, delta)
    return n / (n0 - min(n0 / 2, 1 / s))


def segment_floor(k: float, delta: float) -> float:
    """Floor of a segment of k pools: it depends on k and delta only."""
    a = 2 + 2 * log_term(delta)
    return k * a - math.sqrt(2 * log_term(delta) * k * a)


def itemset_pool_bound(s: float, delta: float, c_max: float) -> tuple[float, float]:
    """(factor of the pool size, entries) that c_max of a representative stream allows."""
    n0 = pool_bound(s, delta)
    factor = c_max / s**3 / n0
    return factor, factor * n0


def fit_c_max(sizes: list[tuple[float, int]], how: str = "max") -> tuple[float, float]:
    """(c, exponent) of size = c * s**-exponent from (support, largest pool) pairs.

    ``max`` takes the cube law and its largest constant; ``regression`` fits both on the logarithms.
    """
    if how == "max":
        return max(f * s**3 for s, f in sizes), 3.0
    xs, ys = [math.log(s) for s, _ in sizes], [math.log(f) for _, f in sizes]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    slope = sum((x - mx) * (y - my) for x, y in zip(xs, ys, strict=True)) / sum((x - mx) ** 2 for x in xs)
    return math.exp(my - slope * mx), -slope


def space_bounds(s: float, eps: float, delta: float, n: int, k: int, m: int, c: float = 1.0) -> dict[str, tuple[str, float]]:
    """Theoretical entries of each method: (kind, bound). k is the number of wanted items, m the domain."""
    ln = math.log
    return {
        "count_sketch": ("false-positive", k / eps * ln(n / delta)),
        "sticky": ("false-positive", ln(1 / (s * delta)) / eps),
        "lossy": ("false-positive", ln(eps * n) / eps),
        "group_test": ("false-positive", k * (ln(k) + ln(1 / delta)) * ln(m)),
        "two_scan_linear": ("false-negative", c / eps * ln(1 / delta)),
        "two_scan_square": ("false-negative", c / eps**2 * ln(1 / delta)),
        "chernoff": ("false-negative", pool_bound(s, delta)),
    }


def memory_bounds(spark: SparkSession, s: float, eps: float, delta: float, n: int, k: int, m: int) -> DataFrame:
    rows = [(name, kind, float(round(v))) for name, (kind, v) in space_bounds(s, eps, delta, n, k, m).items()]
    return spark.createDataFrame(rows, "method string, kind string, entries double")
