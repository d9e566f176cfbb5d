"""Cost model of the traversals: closed forms, and the same from measured direct counts."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.operators.lattice import BROADCAST_MASKS


def edge_counts(n: int) -> dict[str, int]:
    """Edges that each traversal follows over the full lattice of n datasets."""
    return {"top_down": n * 2 ** (n - 1), "bottom_up": 2**n, "extra": (n - 2) * 2 ** (n - 1)}


def lattice_shape(n: int) -> list[int]:
    """Nodes of each level, from the empty set to all datasets."""
    return [math.comb(n, k) for k in range(n + 1)]


def check_cost(dc: DataFrame) -> DataFrame:
    """One row (masks, check_cost): each mask is looked at for all its subsets."""
    return dc.agg(F.count("*").alias("masks"), F.coalesce(F.sum(F.pow(F.lit(2.0), "card")), F.lit(0.0)).alias("check_cost"))


def bottom_up_cost(n: int, m: float) -> float:
    """Masks looked at, if sizes follow the law k (m / 2)**(s - 2) with k = n**2 / 4, times 4."""
    series = n - 1 if m == 1 else (m ** (n - 1) - 1) / (m - 1)
    return n * n * series


def bottom_up_wins(n: int, m: float) -> bool:
    """Whether the masks looked at cost less than the edges that the top-down walk has more."""
    return bottom_up_cost(n, m) < (n - 2) * 2.0 ** (n - 1)


def crossover(m: float, most: int = 25) -> int | None:
    """First number of datasets (3 and up) from which the bottom-up walk wins; None up to ``most``."""
    return next((n for n in range(3, most + 1) if bottom_up_wins(n, m)), None)


def fit_mask_law(dc: DataFrame) -> DataFrame:
    """One row (m, k, sizes): least-squares fit of log masks-of-a-size to log k + (s - 2) log(m / 2)."""
    sizes = dc.groupBy("card").agg(F.count("*").alias("masks"))
    x, y = F.col("card") - 2.0, F.log("masks")
    return sizes.agg(F.round(2 * F.exp(F.regr_slope(y, x)), 6).alias("m"), F.round(F.exp(F.regr_intercept(y, x)), 6).alias("k"), F.count("*").alias("sizes"))


def choose_traversal(dc: DataFrame, n: int) -> str:
    """bottom_up if the measured check cost is under the edges that it saves, else top_down."""
    return "bottom_up" if check_cost(dc).first()["check_cost"] < edge_counts(n)["extra"] else "top_down"


def check_up_sizes(dc: DataFrame, lattice: DataFrame) -> DataFrame:
    """One row (expected, actual): each mask is above 2**bits - 1 - bits nodes of two or more datasets."""
    expected = dc.agg(F.coalesce(F.sum(F.pow(F.lit(2.0), "card") - 1 - F.col("card")), F.lit(0.0)).cast("long").alias("expected"))
    ups = dc.select(F.col("mask").alias("m"))
    if ups.limit(BROADCAST_MASKS + 1).count() > BROADCAST_MASKS:
        raise ValueError(f"over {BROADCAST_MASKS} masks to compare with all nodes")
    pairs = lattice.select("mask").join(F.broadcast(ups), F.col("m").bitwiseAND(F.col("mask")) == F.col("mask"))
    return expected.crossJoin(pairs.agg(F.count("*").alias("actual")))
