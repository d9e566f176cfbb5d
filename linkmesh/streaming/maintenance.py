"""Maintenance on streams: element masks and direct counts as occurrences arrive, and catalogs as links do."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from linkmesh.functions import masks
from linkmesh.operators.equivalence import build_catalog, extend_catalog


def _changes(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """The element's old mask leaves the direct counts, its new one enters."""
    old = state.get[0] if state.exists else 0
    new = old
    for batch in batches:
        for bit in batch["bit"]:
            new |= 1 << int(bit)
    if new == old:
        return
    state.update((new,))
    rows = [(new, 1)] + ([(old, -1)] if old else [])
    yield pd.DataFrame(rows, columns=["mask", "delta"])


def mask_changes(stream: DataFrame) -> DataFrame:
    """(mask, delta) from a stream of (element, bit); the state is one mask per element.

    Sums of delta by mask are the exact direct counts of all that has arrived.
    """
    return stream.groupBy("element").applyInPandasWithState(_changes, "mask long, delta long", "mask long", "append", GroupStateTimeout.NoTimeout)


def direct_counts_of(changes: DataFrame, min_datasets: int = 2) -> DataFrame:
    """(mask, card, cnt) from collected changes."""
    out = changes.groupBy("mask").agg(F.sum("delta").alias("cnt")).where("cnt > 0")
    return out.select("mask", F.bit_count("mask").alias("card"), "cnt").where(F.col("card") >= min_datasets)


def windowed_masks(stream: DataFrame, ts: str = "ts", width: str = "1 day", late: str = "2 hours") -> DataFrame:
    """(start, element, mask): the datasets of each element in each window; late rows are dropped."""
    rows = stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)
    return rows.groupBy(F.window(ts, width), "element").agg(masks.collect_mask(F.col("bit")).alias("mask")).select(F.col("window.start").alias("start"), "element", "mask")


def session_masks(stream: DataFrame, ts: str = "ts", gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """(start, end, element, mask) for sessions of an element's occurrences."""
    rows = stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)
    return rows.groupBy(F.session_window(ts, gap).alias("w"), "element").agg(masks.collect_mask(F.col("bit")).alias("mask")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "element", "mask")


def distinct_occurrences(stream: DataFrame, ts: str = "ts", late: str = "2 hours") -> DataFrame:
    """First arrivals of (dataset_id, element) within the watermark."""
    return stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late).dropDuplicatesWithinWatermark(["dataset_id", "element"])


def catalog_sink(path: str) -> Callable[[DataFrame, int], None]:
    """For foreachBatch: keep the catalog at ``path/<batch>`` closed under the links seen so far."""

    def sink(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        if number == 0:
            catalog = build_catalog(batch)
        else:
            catalog = extend_catalog(spark.read.parquet(f"{path}/{number - 1}"), batch)
        catalog.write.mode("overwrite").parquet(f"{path}/{number}")

    return sink
