"""Baselines: intersections subset by subset, without an index."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.functions import masks
from linkmesh.operators.lattice import all_nodes

#: Occurrences that the in-memory baseline may hold.
MOST_OCCURRENCES = 5_000_000
MOST_DATASETS = 20


def intersections_straightforward(elements: DataFrame, bits: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
    """(mask, level, common) by binary search, set by set, smallest dataset first.

    ``elements`` is (dataset_id, element). Every dataset's sorted element numbers go to all
    tasks, so the input is limited; the cost doubles with each dataset.
    """
    spark = elements.sparkSession
    n = bits.count()
    if n > MOST_DATASETS:
        raise ValueError(f"{n} datasets are too many for set-by-set intersections")
    rows = elements.join(F.broadcast(bits), "dataset_id").select("bit", F.xxhash64("element").alias("e")).distinct().limit(MOST_OCCURRENCES + 1).toPandas()
    if len(rows) > MOST_OCCURRENCES:
        raise MemoryError(f"over {MOST_OCCURRENCES} occurrences")
    sent = spark.sparkContext.broadcast([np.sort(rows["e"][rows["bit"] == i].to_numpy()) for i in range(n)])

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = sent.value
        for batch in batches:
            out = []
            for mask in batch["mask"].tolist():
                order = sorted((i for i in range(n) if mask >> i & 1), key=lambda i: len(held[i]))
                common = held[order[0]]
                for i in order[1:]:
                    if not len(common):
                        break
                    at = np.searchsorted(held[i], common)
                    at[at == len(held[i])] = 0
                    common = common[held[i][at] == common] if len(held[i]) else common[:0]
                out.append((mask, mask.bit_count(), len(common)))
            yield pd.DataFrame(out, columns=["mask", "level", "common"])

    nodes = all_nodes(spark, n) if nodes is None else nodes.select("mask")
    return nodes.mapInPandas(scan, "mask long, level int, common long").where("common > 0")


def intersections_by_semi_joins(elements: DataFrame, bits: DataFrame, node_masks: list[int]) -> DataFrame:
    """The same as a chain of semi joins for each of a few sets, smallest dataset first."""
    rows = elements.join(F.broadcast(bits), "dataset_id").select("bit", "element").distinct()
    sizes = {r["bit"]: r["n"] for r in rows.groupBy("bit").agg(F.count("*").alias("n")).collect()}
    out = None
    for mask in node_masks:
        order = sorted((i for i in range(masks.LONG_BITS) if mask >> i & 1), key=lambda i: sizes.get(i, 0))
        common = rows.where(F.col("bit") == order[0]).select("element")
        for i in order[1:]:
            common = common.join(rows.where(F.col("bit") == i).select("element"), "element", "left_semi")
        row = common.agg(F.count("*").alias("common")).select(F.lit(mask).cast("long").alias("mask"), F.lit(mask.bit_count()).alias("level"), "common")
        out = row if out is None else out.unionAll(row)
    return out.where("common > 0")
