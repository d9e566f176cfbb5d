"""Approximate common counts by sketches and by sampling objects."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.operators.elements import with_elements


def error_bound(method: str, a: int, b: int, common: int, union: int, sketch: int = 4096, one_in: int = 16) -> float:
    """Five standard errors of the common count of two sets of these sizes.

    theta: the intersection is counted among ``sketch`` retained values of the union;
    sampling: a binomial sample; inclusion_exclusion: 1.04 / sqrt(sketch) for each of the sizes.
    """
    if method == "theta":
        return 5 * max(common * union / sketch, 1.0) ** 0.5
    if method == "sampling":
        return 5 * max(common * (one_in - 1), one_in) ** 0.5
    if method == "inclusion_exclusion":
        return 5 * 1.04 / sketch**0.5 * (a * a + b * b + union * union) ** 0.5
    raise ValueError(f"unknown method {method!r}")


def by_theta(occ: DataFrame, catalog: DataFrame | None, datasets: list[int], lg_entries: int = 12) -> DataFrame:
    """One row (estimate): intersection of one theta sketch per dataset."""
    rows = with_elements(occ, catalog).where(F.col("dataset_id").isin(datasets))
    parts = [F.theta_sketch_agg(F.when(F.col("dataset_id") == d, F.col("element")), F.lit(lg_entries)).alias(f"s{i}") for i, d in enumerate(datasets)]
    both = reduce(F.theta_intersection, [F.col(f"s{i}") for i in range(len(datasets))])
    return rows.agg(*parts).select(F.theta_sketch_estimate(both).alias("estimate"))


def by_sampling(occ: DataFrame, catalog: DataFrame | None, datasets: list[int], one_in: int = 16) -> DataFrame:
    """One row (estimate): exact count over a hash sample of objects, scaled.

    Objects are sampled, not occurrences, so that an object is in or out for all datasets.
    """
    rows = with_elements(occ, catalog).where(F.col("dataset_id").isin(datasets))
    rows = rows.where(F.pmod(F.xxhash64("element"), F.lit(one_in)) == 0)
    common = rows.groupBy("element").agg(F.count_distinct("dataset_id").alias("n")).where(F.col("n") == len(set(datasets)))
    return common.agg((F.count("*") * one_in).alias("estimate"))


def by_inclusion_exclusion(occ: DataFrame, catalog: DataFrame | None, a: int, b: int, lg_k: int = 12) -> DataFrame:
    """One row (estimate) for a pair: sizes of two HLL sketches less the size of their union."""
    rows = with_elements(occ, catalog).where(F.col("dataset_id").isin([a, b]))
    sketch = lambda d: F.hll_sketch_agg(F.when(F.col("dataset_id") == d, F.col("element")), F.lit(lg_k))
    out = rows.agg(sketch(a).alias("x"), sketch(b).alias("y"))
    union = F.hll_sketch_estimate(F.hll_union("x", "y"))
    return out.select((F.hll_sketch_estimate("x") + F.hll_sketch_estimate("y") - union).alias("estimate"))
