"""Sample sizes and the probabilities behind them, and stated costs as numbers."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def lower_tail(f, delta, z) -> Column:
    """Bound on the chance that fewer than (1 - delta) f z of z draws are accepted."""
    return F.exp(-F.lit(delta) * F.lit(delta) * F.lit(f) * F.lit(z) / 2)


def z_for_lower_tail(n: float, f: float, delta: float, c: float = 1.0, printed: bool = False) -> int:
    """Draws that bring the bound to n**-c; ``printed`` has delta where the bound needs its square."""
    return math.ceil(2 * c * math.log(n) / (f * (delta if printed else delta**2)))


def order_tail(gap, z) -> Column:
    """Bound on the chance that z draws order two nodes wrongly whose shares differ by ``gap``."""
    return F.exp(-F.lit(gap) * F.lit(gap) * F.lit(z) / 3)


def order_tail_exact(fu: float, fv: float, z: int) -> float:
    return math.exp(-((fv - fu) * z) ** 2 / ((fu + fv - 2 * fu * fv + 1 / 3) * z))


def z_for_order(eps: float, gap: float) -> int:
    return math.ceil(3 * math.log(1 / eps) / gap**2)


def rounds_bound(n_candidates: int, k: int, percent: float) -> int:
    """Most rounds until no more than k are left when each drops a share of what is left."""
    return 1 if n_candidates <= k else math.ceil(math.log(n_candidates / k) / -math.log(1 - percent / 100)) + 1


def rounds_bound_of_first_size(percent: float) -> int:
    """The looser reading: each round drops a share of the first size."""
    return math.ceil(100 / percent)


def cost_terms(spark: SparkSession, nodes: int, degree: float | None, letters: int, hub_nodes: int, candidate_nodes: int, z: int, d: int = 2) -> DataFrame:
    """(phase, measure, value); null where a graph without edges has no ``degree``."""
    depth = math.log(max(nodes, 2))
    of_degree = lambda value: None if degree is None else float(value(degree))
    rows = [
        ("inference", "time", of_degree(lambda x: depth * x**depth * letters**depth)),
        ("inference", "space", of_degree(lambda x: x**depth)),
        ("candidates", "time", of_degree(lambda x: hub_nodes * x**d)),
        ("candidates", "space", float(nodes)),
        ("ranking", "time", candidate_nodes * (z * depth + math.log(max(candidate_nodes, 2)))),
        ("ranking", "space", float(candidate_nodes)),
    ]
    return spark.createDataFrame(rows, "phase string, measure string, value double")


# A published rational approximation of the complementary error function.
ERFC_TERMS = (-1.26551223, 1.00002368, 0.37409196, 0.09678418, -0.18628806, 0.27886807, -1.13520398, 1.48851587, -0.82215223, 0.17087277)


def survey_significance(counts: DataFrame, asked: int | Column = 58) -> DataFrame:
    """``counts`` (question, yes) with share and the two-sided p-value under a fair coin, by the normal curve."""
    asked = F.lit(asked).cast("double")
    z = F.abs(F.col("yes") - asked / 2) / (F.sqrt(asked) / 2)
    # a rational approximation of the complementary error function, to 1.2e-7
    x = z / F.lit(math.sqrt(2))
    t = F.lit(1.0) / (F.lit(1.0) + F.lit(0.5) * x)
    poly = F.lit(0.0)
    for c in reversed(ERFC_TERMS):
        poly = poly * t + F.lit(c)
    return counts.withColumn("share", F.col("yes") / asked).withColumn("p_value", F.least(F.lit(1.0), t * F.exp(-x * x + poly)))
