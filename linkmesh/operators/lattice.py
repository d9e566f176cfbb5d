"""Lattice of measurements: the number of objects common to every set of datasets.

All methods read direct counts (mask, card, cnt), not the data: the common count of a set
is the sum of the direct counts of its supersets. A node exists if its count is positive.
Masks are BIGINTs (up to 63 datasets). Results are (mask, level, common).
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkmesh.functions import masks
from linkmesh.staging import Stage

#: Rows that an unthresholded method may produce.
MOST_NODES = 50_000_000
#: Subsets up to a given level that masks may be exploded to.
MOST_SETS = 1_000_000_000
#: Masks that one task gathers for a seed.
MOST_IN_SEED = 500_000
#: Datasets above a node's highest one that are settled by one dense transform.
DENSE_BITS = 16
#: Distinct masks that are broadcast (16 bytes each); beyond, seeds carry their own.
BROADCAST_MASKS = 2_000_000


def _guard(dc: DataFrame, most: int, max_level: int | None, card: Column | None = None, min_level: int = 0) -> None:
    """Refuse if the masks have more than ``most`` subsets between the levels."""
    sizes = dc.groupBy((F.col("card") if card is None else card).alias("card")).agg(F.count("*").alias("n")).collect()
    each = {r["card"]: sum(math.comb(r["card"], k) for k in range(min_level, min(r["card"], r["card"] if max_level is None else max_level) + 1)) for r in sizes}
    total = sum(each[r["card"]] * r["n"] for r in sizes)
    if total > most:
        raise ValueError(f"about {total:.3g} subsets, more than {most:.3g}: set a level, a threshold or fewer datasets")


def _checked(df: DataFrame, most: int) -> DataFrame:
    """``df`` for a broadcast that a join without an equality needs; refused beyond its bound."""
    if df.limit(most + 1).count() > most:
        raise ValueError(f"over {most} rows to compare with all others")
    return F.broadcast(df)


def _finish(nodes: DataFrame, min_level: int, max_level: int | None = None) -> DataFrame:
    out = nodes.select("mask", F.bit_count("mask").alias("level"), F.col("common").cast("long").alias("common"))
    out = out.where(F.col("level") >= min_level)
    return out if max_level is None else out.where(F.col("level") <= max_level)


def common_count(dc: DataFrame, mask: int) -> DataFrame:
    """One row (common): objects in all datasets of the mask; 0 if there are none."""
    return dc.where(masks.includes(F.col("mask"), mask)).agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("common"))


def restrict_to(dc: DataFrame, mask: int, min_card: int = 2) -> DataFrame:
    """Direct counts when only the datasets of the mask exist: masks that meet it alike collapse."""
    out = dc.groupBy(F.col("mask").bitwiseAND(F.lit(mask).cast("long")).alias("mask")).agg(F.sum("cnt").alias("cnt"))
    return out.select("mask", F.bit_count("mask").alias("card"), "cnt").where(F.col("card") >= min_card)


def containing(dc: DataFrame, mask: int) -> DataFrame:
    """Direct counts of the masks that hold all these datasets."""
    return dc.where(masks.includes(F.col("mask"), mask))


def up_sets(dc: DataFrame, nodes: DataFrame) -> DataFrame:
    """(mask, up): for each node, the masks with a direct count that include it, ascending."""
    up = dc.select(F.col("mask").alias("m"))
    found = _checked(nodes.select("mask"), BROADCAST_MASKS).join(up, masks.includes(F.col("m"), F.col("mask")))
    return found.groupBy("mask").agg(F.sort_array(F.collect_list("m")).alias("up"))


def explode_subsets(dc: DataFrame, min_level: int = 2, max_level: int | None = None) -> DataFrame:
    """Every direct mask adds its count to each of its subsets; one shuffle."""
    _guard(dc, MOST_NODES if max_level is None else MOST_SETS, max_level)
    rows = dc.select(F.explode(masks.subsets(F.col("mask"), max_level)).alias("mask"), "cnt").where(F.bit_count("mask") >= min_level)
    return _finish(rows.groupBy("mask").agg(F.sum("cnt").alias("common")), min_level)


def top_down(dc: DataFrame, min_level: int = 2) -> DataFrame:
    """Breadth-first from the highest level: each node hands the masks above it to all its direct subsets.

    The same mask reaches a node from several parents, so masks are united, never counts added.
    """
    _guard(dc, MOST_NODES // 20, None)
    spark = dc.sparkSession
    stage = Stage(spark, "top-down")
    dc = stage.put(dc.select("mask", "card", "cnt"), "dc")
    top = dc.agg(F.max("card")).first()[0]
    if top is None:
        return _finish(dc.select("mask", F.col("cnt").alias("common")), min_level)
    handed = dc.limit(0).select("mask", F.col("mask").alias("up"), "cnt")
    levels = []
    for level in range(top, min_level - 1, -1):
        own = dc.where(F.col("card") == level).select("mask", F.col("mask").alias("up"), "cnt")
        here = stage.put(handed.unionAll(own).distinct(), f"level{level}")
        levels.append(here.groupBy("mask").agg(F.sum("cnt").alias("common")))
        handed = here.select(F.explode(F.transform(masks.positions(F.col("mask")), lambda i: F.col("mask").bitwiseXOR(masks.bit(i)))).alias("mask"), "up", "cnt")
    out = levels[0]
    for other in levels[1:]:
        out = out.unionAll(other)
    return _finish(out, min_level)


def bit_sweep(dc: DataFrame, n: int, min_level: int = 2) -> DataFrame:
    """For each dataset, nodes that hold it also add to the node without it; n small shuffles."""
    _guard(dc, MOST_NODES, None)
    stage = Stage(dc.sparkSession, "sweep")
    nodes = dc.select("mask", F.col("cnt").alias("common"))
    for i in range(n):
        held = F.call_function("getbit", F.col("mask"), F.lit(i)) == 1
        less = nodes.where(held).select(F.col("mask").bitwiseXOR(masks.bit(i)).alias("mask"), "common")
        nodes = nodes.unionAll(less).groupBy("mask").agg(F.sum("common").alias("common"))
        if i % 4 == 3:
            nodes = stage.put(nodes, f"bit{i}")
    return _finish(nodes, min_level)


def _below(mask: int, up: np.ndarray, counts: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """All nodes (mask, common) of a mask and any datasets above its highest one, ``bits`` of them, by a dense sum over supersets."""
    shift = mask.bit_length()
    common = np.bincount(up >> shift, weights=counts, minlength=1 << bits).astype(np.int64)
    for k in range(bits):
        pairs = common.reshape(-1, 2, 1 << k)
        pairs[:, 0] += pairs[:, 1]
    return mask | np.arange(1 << bits, dtype=np.int64) << shift, common


def walk(seed: int, up: np.ndarray, counts: np.ndarray, min_common: int, full_levels: int, max_level: int, n: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Depth-first batches of nodes (masks, commons) from a seed, by datasets above its highest one.

    A child's masks are those of its parent that hold the added dataset. A node is given if
    its count is positive and, above ``full_levels``, at least ``min_common``; only nodes
    that may have such children are extended. A node with few datasets above it and many
    nodes there is settled with all of them at once.
    """
    every = np.arange(n)
    stack = [(seed, up, counts, int(counts.sum()))]
    lone: list[tuple[int, int]] = []
    while stack:
        mask, up, counts, common = stack.pop()
        level = mask.bit_count()
        if common <= 0 or level > full_levels and common < min_common:
            continue
        bits = n - mask.bit_length()
        if 2 <= bits <= DENSE_BITS and np.exp2(np.bitwise_count(up >> mask.bit_length())).sum() >= (1 << bits) / 16:
            masks_here, commons = _below(mask, up, counts, bits)
            levels = np.bitwise_count(masks_here)
            keep = (commons > 0) & (levels <= max_level) & ((levels <= full_levels) | (commons >= min_common))
            yield masks_here[keep], commons[keep]
            continue
        lone.append((mask, common))
        if len(lone) == 65_536:
            yield tuple(np.array(lone, np.int64).T)
            lone = []
        if level >= max_level or level >= full_levels and common < min_common:
            continue
        higher = every[mask.bit_length() :]
        has = (up[:, None] >> higher[None, :]) & 1
        sums = counts @ has
        for k in np.flatnonzero(sums > 0):
            own = has[:, k] == 1
            stack.append((mask | 1 << int(higher[k]), up[own], counts[own], int(sums[k])))
    if lone:
        yield tuple(np.array(lone, np.int64).T)


def _from_seeds(seeds: DataFrame, level: int, min_common: int, full_levels: int, most: int, n: int) -> DataFrame:
    """Nodes (mask, common) of seeds (seed, mask, cnt) that gather their own masks.

    A seed with more than ``MOST_IN_SEED`` masks is not gathered: it gives its own node from a
    sum, and its masks go on to the seeds with one dataset more above its highest one.
    """
    stage = Stage(seeds.sparkSession, "seeds")
    out: list[DataFrame] = []
    while True:
        seeds = stage.put(seeds, f"level{level}")
        sizes = stage.put(seeds.groupBy("seed").agg(F.count("*").alias("n"), F.sum("cnt").alias("common")), "sizes")
        light = seeds.join(sizes.where(F.col("n") <= MOST_IN_SEED).select("seed"), "seed", "left_semi")

        def group(batch: pd.DataFrame) -> pd.DataFrame:
            held = list(walk(int(batch["seed"].iat[0]), batch["mask"].to_numpy(np.int64), batch["cnt"].to_numpy(np.int64), min_common, full_levels, most, n))
            both = [np.concatenate(x) for x in zip(*held)] or [np.zeros(0, np.int64)] * 2
            return pd.DataFrame({"mask": both[0], "common": both[1]})

        out.append(light.groupBy("seed").applyInPandas(group, "mask long, common long"))
        heavy = sizes.where((F.col("n") > MOST_IN_SEED) & ((F.col("common") >= min_common) | F.lit(level <= full_levels)))
        if not heavy.limit(1).count():
            return reduce(DataFrame.unionAll, out)
        out.append(heavy.select(F.col("seed").alias("mask"), "common"))
        if level >= most:
            return reduce(DataFrame.unionAll, out)
        top = F.floor(F.log2("seed") + 1e-9)
        more = F.filter(masks.positions(F.col("mask")), lambda i: i > top)
        seeds = seeds.join(heavy.select("seed"), "seed", "left_semi").select("seed", "mask", "cnt", F.explode(more).alias("i"))
        seeds = seeds.select(F.col("seed").bitwiseOR(masks.bit(F.col("i"))).alias("seed"), "mask", "cnt")
        level += 1


def bottom_up(dc: DataFrame, min_level: int = 2, seed_level: int = 2, min_common: int = 1, full_levels: int = 0, max_level: int | None = None, n: int = masks.LONG_BITS) -> DataFrame:
    """Depth-first from pairs (or larger seeds): each node once, memory by depth only.

    ``full_levels``: levels up to this one are given whole; above, only counts of at least
    ``min_common``. Seeds are dealt to tasks; direct counts are broadcast while they are at
    most ``BROADCAST_MASKS``, else each seed gathers its own.
    """
    spark = dc.sparkSession
    most = max_level or n
    seeds = dc.select(F.explode(masks.subsets(F.col("mask"), seed_level)).alias("seed"), "mask", "cnt").where(F.bit_count("seed") == seed_level)
    parts = spark.sparkContext.defaultParallelism * 4

    def rows(nodes: Iterator[tuple[np.ndarray, np.ndarray]]) -> Iterator[pd.DataFrame]:
        for mask, common in nodes:
            for at in range(0, len(mask), 65_536):
                yield pd.DataFrame({"mask": mask[at : at + 65_536], "common": common[at : at + 65_536]})

    if dc.count() <= BROADCAST_MASKS:
        table = dc.select("mask", "cnt").orderBy("mask").toPandas()
        sent = spark.sparkContext.broadcast((table["mask"].to_numpy(np.int64), table["cnt"].to_numpy(np.int64)))

        def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            up, counts = sent.value
            for batch in batches:
                for seed in batch["seed"].tolist():
                    own = up & seed == seed
                    yield from rows(walk(seed, up[own], counts[own], min_common, full_levels, most, n))

        found = seeds.select("seed").distinct().repartition(parts, "seed").mapInPandas(scan, "mask long, common long")
    else:

        found = _from_seeds(seeds, seed_level, min_common, full_levels, most, n)
    return _finish(found, min_level)


def level_wise(dc: DataFrame, min_level: int = 2, min_common: int = 1, max_level: int | None = None) -> DataFrame:
    """Bottom-up by levels in plain DataFrames: a node with its masks, widened by one higher dataset."""
    stage = Stage(dc.sparkSession, "level-wise")
    pairs = dc.select(F.explode(masks.subsets(F.col("mask"), 2)).alias("node"), F.col("mask").alias("up"), "cnt").where(F.bit_count("node") == 2)
    level, out = 2, None
    while True:
        nodes = pairs.groupBy("node").agg(F.sum("cnt").alias("common")).where(F.col("common") >= min_common)
        nodes = stage.put(nodes, f"level{level}")
        out = nodes if out is None else out.unionAll(nodes)
        if level == (max_level or masks.LONG_BITS) or not nodes.limit(1).count():
            break
        kept = pairs.join(nodes.select("node"), "node", "left_semi")
        top = F.floor(F.log2("node") + 1e-9)
        more = F.filter(masks.positions(F.col("up")), lambda i: i > top)
        pairs = stage.put(kept.select("node", "up", "cnt", F.explode(more).alias("i")).select(F.col("node").bitwiseOR(masks.bit(F.col("i"))).alias("node"), "up", "cnt"), f"up{level}")
        level += 1
    return _finish(out.withColumnRenamed("node", "mask"), min_level)


def all_nodes(spark, n: int, min_level: int = 2) -> DataFrame:
    """All masks of n datasets from a level on."""
    return spark.range(1, 1 << n).select(F.col("id").alias("mask")).where(F.bit_count("mask") >= min_level)


def by_scan(dc: DataFrame, nodes: DataFrame, min_level: int = 2) -> DataFrame:
    """Baseline: all direct counts are read for each node."""
    pairs = nodes.select("mask").join(_checked(dc.select(F.col("mask").alias("m"), "cnt"), BROADCAST_MASKS), masks.includes(F.col("m"), F.col("mask")))
    return _finish(pairs.groupBy("mask").agg(F.sum("cnt").alias("common")), min_level)


def by_index_scan(index: DataFrame, nodes: DataFrame, min_level: int = 2) -> DataFrame:
    """Baseline: the element index is read for each node."""
    pairs = index.select(F.col("mask").alias("m")).join(_checked(nodes.select("mask"), BROADCAST_MASKS), masks.includes(F.col("m"), F.col("mask")))
    return _finish(pairs.groupBy("mask").agg(F.count("*").alias("common")), min_level)


def lattice_edges(nodes: DataFrame) -> DataFrame:
    """(src, dst, added): edges from a node to the nodes with one more dataset; added is its position."""
    down = nodes.select(F.col("mask").alias("dst"), F.explode(masks.positions(F.col("mask"))).alias("added"))
    down = down.withColumn("src", F.col("dst").bitwiseXOR(masks.bit(F.col("added"))))
    return down.join(nodes.select(F.col("mask").alias("src")), "src", "left_semi").select("src", "dst", "added")


def navigate(nodes: DataFrame, mask: int, direction: str = "up") -> DataFrame:
    """Nodes one step above (supersets) or below (subsets) a node."""
    here = F.lit(mask).cast("long")
    step = 1 if direction == "up" else -1
    test = masks.includes(F.col("mask"), here) if step > 0 else masks.includes(here, F.col("mask"))
    return nodes.where(test & (F.bit_count("mask") == mask.bit_count() + step))


def max_connected_level(dc: DataFrame) -> DataFrame:
    """One row (level): the size of the largest set with a common object."""
    return dc.agg(F.coalesce(F.max("card"), F.lit(0)).alias("level"))


class AdaptiveLattice:
    """Nodes on demand: the masks above an answered node serve its supersets."""

    def __init__(self, dc: DataFrame, most: int = BROADCAST_MASKS):
        rows = dc.select("mask", "cnt").limit(most + 1).toPandas()
        if len(rows) > most:
            raise MemoryError(f"over {most} distinct masks")
        self._up = {0: (rows["mask"].to_numpy(np.int64), rows["cnt"].to_numpy(np.int64))}
        self.reused = 0

    def node(self, mask: int) -> int:
        """Common count of a mask, from its smallest answered subset's masks."""
        best = min((m for m in self._up if m & mask == m), key=lambda m: len(self._up[m][0]))
        self.reused += best != 0
        up, counts = self._up[best]
        own = up & mask == mask
        self._up[mask] = up[own], counts[own]
        return int(counts[own].sum())


# Sets of very many datasets: masks are sorted id arrays.


def id_subsets(dc: DataFrame, level: int) -> DataFrame:
    """(ids, common) for all sets of 2 or 3 datasets with a common object; ids is comma-joined.

    ``dc`` has mask as a sorted array of ids, and cnt. Sets are built by exploding one place
    after the other, so that no row holds more than the ids of one mask, and are summed up
    before the shuffle; more than ``MOST_SETS`` of them are refused.
    """
    some = dc.where(F.size("mask") >= level)
    _guard(some, MOST_SETS, level, F.size("mask"), level)
    names = [f"d{k}" for k in range(level)]
    rows = some.select(F.col("mask").alias("rest"), "cnt")
    for name in names[:-1]:
        more = F.transform("rest", lambda x, i: F.struct(x.alias("id"), (i + 2).alias("next")))
        rows = rows.select(*names[: names.index(name)], "rest", "cnt", F.explode(more).alias("x"))
        rows = rows.select(*names[: names.index(name)], F.col("x.id").alias(name), F.slice("rest", F.col("x.next"), F.size("rest")).alias("rest"), "cnt")
    rows = rows.select(*names[:-1], F.explode("rest").alias(names[-1]), "cnt").groupBy(*names).agg(F.sum("cnt").cast("long").alias("common"))
    return rows.select(F.concat_ws(",", *[F.col(c).cast("string") for c in names]).alias("ids"), "common")
