"""The engine as SQL: views, inlined functions and a table function."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf


def register(spark: SparkSession, **views: DataFrame) -> None:
    """Register tables as temporary views and the functions is_subset_mask, mask_level and prefix_of."""
    for name, df in views.items():
        df.createOrReplaceTempView(name)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION is_subset_mask(b BIGINT, m BIGINT) RETURNS BOOLEAN RETURN (m & b) = b")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION mask_level(m BIGINT) RETURNS INT RETURN bit_count(m)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION prefix_of(uri STRING) RETURNS STRING RETURN regexp_extract(uri, '^(.*[/#:])', 1)")


@udtf(returnType="mask: bigint, common: bigint")
class LatticeOfSeed:
    """For each seed's partition of rows (seed, mask, cnt): its nodes, depth first."""

    def __init__(self):
        self.rows = []

    def eval(self, row):
        self.rows.append((row["seed"], row["mask"], row["cnt"]))

    def terminate(self):
        if not self.rows:
            return
        seed = self.rows[0][0]
        stack = [(seed, [(m, c) for _, m, c in self.rows])]
        while stack:
            mask, up = stack.pop()
            yield mask, sum(c for _, c in up)
            joint = 0
            for m, _ in up:
                joint |= m
            for i in range(mask.bit_length(), joint.bit_length()):
                own = [(m, c) for m, c in up if m >> i & 1]
                if own:
                    stack.append((mask | 1 << i, own))


def lattice_by_table_function(spark: SparkSession, dc: DataFrame) -> DataFrame:
    """(mask, common) of all nodes from pairs on, by the table function."""
    from pyspark.sql import functions as F

    from linkmesh.functions import masks

    spark.udtf.register("lattice_of_seed", LatticeOfSeed)
    seeds = dc.select(F.explode(masks.subsets(F.col("mask"), 2)).alias("seed"), "mask", "cnt").where("bit_count(seed) = 2")
    seeds.createOrReplaceTempView("linkmesh_seeds")
    return spark.sql("SELECT mask, common FROM lattice_of_seed(TABLE(SELECT seed, mask, cnt FROM linkmesh_seeds) PARTITION BY seed)")
