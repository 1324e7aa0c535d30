"""Model of the search tree's size, beside what is measured. Values are doubles: a share of 1/k makes them fractions."""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession


@lru_cache(maxsize=None)
def gamma(m: int, k: int, sigma: int) -> float:
    """Number of edit sequences of k operations on a pattern of m symbols over sigma letters."""
    if k == 0:
        return 1.0
    if m == 0:
        return 0.0
    if m == 1:
        return 2.0 * sigma if k == 1 else (2.0 * sigma - 1) * sigma ** (k - 1)
    shares = sum((sigma**j + (sigma - 1) * sigma ** (j - 1)) * gamma(m - 1, k - j, sigma) for j in range(1, k + 1))
    return gamma(m - 1, k, sigma) + gamma(m - 1, k - 1, sigma) + shares / k


def leaf_bound(m: int, k: int, sigma: int) -> float:
    """Expected leaves of the search tree by the probability that enough symbols occur; has no factor for the text's length."""
    return sum(gamma(m, j, sigma) / float(sigma) ** (m - j) for j in range(1, k + 1))


def bounds(k: int, sigma: int, pieces: int = 1) -> tuple[float, float]:
    """(sigma ** 2k, sigma ** (2k / pieces)): bounds on the nodes of the tree and of the search by pieces."""
    return float(sigma) ** (2 * k), float(sigma) ** (2 * k / pieces)


def cost_model(spark: SparkSession, ks, m: int, sigma: int, pieces: int = 1, occurrences: int = 1) -> DataFrame:
    """(k, m, sigma, gamma, leaf_bound, node_bound, pieces_bound, work_bound, check_bound) for each k.

    ``work_bound`` is k times the nodes; ``check_bound`` the banded check of ``occurrences`` places in the second step.
    """
    rows = []
    for k in ks:
        whole, part = bounds(k, sigma, pieces)
        rows.append((k, m, sigma, gamma(m, k, sigma), leaf_bound(m, k, sigma), whole, part, k * whole, float(occurrences * k * m)))
    return spark.createDataFrame(rows, "k bigint, m bigint, sigma bigint, gamma double, leaf_bound double, node_bound double, pieces_bound double, work_bound double, check_bound double")
