"""Questions about a collection: lookup, most connected datasets, rankings, gains, publishing."""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkmesh.functions import masks
from linkmesh.operators import lattice as lat
from linkmesh.operators.elements import with_elements
from linkmesh.staging import few

#: Distinct masks that a greedy choice may hold on the driver.
MOST_MASKS = 2_000_000


def lookup_entity(uri: str, triples: DataFrame, catalog: DataFrame) -> DataFrame:
    """All triples, with their dataset, that mention a URI or an equivalent of it."""
    own = catalog.where(F.col("uri") == uri).select("class_id")
    members = catalog.join(F.broadcast(own.limit(1)), "class_id", "left_semi").select("uri")
    names = few(members.unionAll(triples.sparkSession.range(1).select(F.lit(uri).alias("uri"))).distinct(), MOST_MASKS)
    by_subject = triples.join(names, triples.s == names.uri, "left_semi")
    by_object = triples.where("o_is_uri").join(names, triples.o == names.uri, "left_semi")
    return by_subject.unionAll(by_object).distinct()


def most_connected(dc: DataFrame, position: int, k: int, ids: list[int]) -> DataFrame:
    """(dataset_id, common): the k datasets with most objects in common with one; ties by id."""
    others = lat.containing(dc, 1 << position).select(F.explode(masks.positions(F.col("mask"))).alias("bit"), "cnt").where(F.col("bit") != position)
    name = F.element_at(F.array(*[F.lit(i) for i in ids]), F.col("bit") + 1)
    return others.groupBy(name.alias("dataset_id")).agg(F.sum("cnt").alias("common")).orderBy(F.desc("common"), "dataset_id").limit(k)


def pluralism(dc: DataFrame, position: int, chosen: int) -> DataFrame:
    """One row (objects, mean_sources): datasets, of a dataset and a chosen mask, per shared object of the dataset."""
    here = lat.containing(dc, 1 << position)
    seen = F.bit_count(F.col("mask").bitwiseAND(F.lit(chosen | 1 << position).cast("long")))
    return here.agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("objects"), F.round(F.sum(seen * F.col("cnt")) / F.sum("cnt"), 6).alias("mean_sources"))


def maximize_pluralism(dc: DataFrame, position: int, k: int, mode: str = "mean", r: int = 3) -> list[int]:
    """Positions of k datasets that raise the number of sources of a dataset's objects.

    mean: the additive reading, whose best choice is the k most connected datasets;
    coverage: greedily most objects with at least r sources (the dataset itself counts),
    ties by partial progress and then by position.
    """
    rows = lat.containing(dc, 1 << position).select("mask", "cnt").limit(MOST_MASKS + 1).toPandas()
    if len(rows) > MOST_MASKS:
        raise MemoryError(f"over {MOST_MASKS} distinct masks")
    up, counts = rows["mask"].to_numpy(np.int64), rows["cnt"].to_numpy(np.int64)
    has = (up[:, None] >> np.arange(masks.LONG_BITS)) & 1
    has[:, position] = 0
    sources, chosen = np.ones(len(up), np.int64), []
    for _ in range(k):
        if mode == "mean":
            gain = counts @ has
        else:
            after = sources[:, None] + has
            gain = (counts[:, None] * (after >= r)).sum(axis=0) * (1 << 20) + (counts[:, None] * np.minimum(after, r)).sum(axis=0)
        gain = gain.astype(np.int64)
        gain[[*chosen, position]] = -1
        best = int(np.argmax(gain))
        if not has[:, best].any():
            break
        chosen.append(best)
        sources = sources + has[:, best]
    return chosen


def top_subsets(lattice: DataFrame, min_level: int = 3, n: int = 10, exclude: int = 0) -> DataFrame:
    """The n nodes with most common objects, of a level or more, without the datasets of a mask; ties by mask."""
    out = lattice.where((F.col("level") >= min_level) & (F.col("mask").bitwiseAND(F.lit(exclude).cast("long")) == 0))
    return out.orderBy(F.desc("common"), "mask").limit(n)


def max_subset_per_level(lattice: DataFrame, domain_masks: dict[str, int]) -> DataFrame:
    """(domain, level, mask, common): the best node of each level inside each domain, and over all ('mix').

    ``domain_masks`` has the datasets of each domain; a node of one domain is pure. Ties by mask.
    """
    pure = [F.when(masks.includes(F.lit(m).cast("long"), F.col("mask")), F.lit(d)) for d, m in domain_masks.items()]
    rows = lattice.withColumn("domain", F.explode(F.array_append(F.filter(F.array(*pure), lambda d: d.isNotNull()), F.lit("mix"))))
    best = F.row_number().over(Window.partitionBy("domain", "level").orderBy(F.desc("common"), "mask"))
    return rows.withColumn("place", best).where("place = 1").select("domain", "level", "mask", "common")


def sets_per_threshold(nodes: DataFrame, thresholds: list[int]) -> DataFrame:
    """(threshold, sets): nodes with at least so many common objects, for each threshold."""
    steps = F.explode(F.array(*[F.lit(t).cast("long") for t in thresholds]))
    found = nodes.select("common", steps.alias("threshold")).groupBy("threshold").agg(F.count_if(F.col("common") >= F.col("threshold")).alias("sets"))
    return found


def frequent_objects_by_dataset(index: DataFrame, rwo: DataFrame, r: int = 3) -> DataFrame:
    """(dataset_id, objects, pct): objects in at least r datasets, and their part of the dataset's own objects.

    ``index`` has mask as a sorted array of dataset ids.
    """
    own = index.where(F.col("card") >= r).groupBy("mask").agg(F.count("*").alias("cnt")).select(F.explode("mask").alias("dataset_id"), "cnt").groupBy("dataset_id").agg(F.sum("cnt").alias("objects"))
    return own.join(rwo, "dataset_id").select("dataset_id", "objects", F.round(100 * F.col("objects") / F.col("rwo"), 6).alias("pct"))


def datasets_with_at_least(frequent: DataFrame, least: list[int]) -> DataFrame:
    """(least, datasets): datasets with at least so many frequent objects."""
    steps = F.explode(F.array(*[F.lit(x).cast("long") for x in least]))
    return frequent.select("objects", steps.alias("least")).groupBy("least").agg(F.count_if(F.col("objects") >= F.col("least")).alias("datasets"))


def connected_sets(occ: DataFrame, catalog: DataFrame | None, level: int) -> DataFrame:
    """(ids, common): all sets of 2 or 3 datasets that share an object; any number of datasets."""
    index = masks.MaskCodec(1 << 20, "ids").build(with_elements(occ, catalog), "element", "dataset_id").where("card >= 2")
    return lat.id_subsets(index.groupBy("mask").agg(F.count("*").alias("cnt")), level)


def closure_gain(occ: DataFrame, catalog: DataFrame, level: int, links: DataFrame | None = None) -> DataFrame:
    """One row (connected, without, gained, pct) for pairs or triads.

    without: sets that share a URI as it is written; with ``links``, also those that share
    one over a single stated link.
    """
    after = connected_sets(occ, catalog, level).select("ids")
    if links is None:
        before = connected_sets(occ, None, level).select("ids")
    else:
        pairs = links.select("u", "v").distinct()
        one_hop = occ.join(pairs, occ.uri == pairs.u).select("dataset_id", F.concat_ws("\x1f", "u", "v").alias("uri"))
        one_hop = one_hop.unionAll(occ.join(pairs, occ.uri == pairs.v).select("dataset_id", F.concat_ws("\x1f", "u", "v").alias("uri"))).unionAll(occ)
        before = connected_sets(one_hop.distinct(), None, level).select("ids")
    both = after.join(before.withColumn("old", F.lit(1)), "ids", "left")
    out = both.agg(F.count("*").alias("connected"), F.count("old").alias("without"))
    gained = F.col("connected") - F.col("without")
    return out.select("connected", "without", gained.alias("gained"), F.round(100 * gained / F.col("connected"), 6).alias("pct"))


def pair_bridges(occ: DataFrame, links: DataFrame) -> DataFrame:
    """(a, b, links): stated links between two datasets' URIs, a < b; the pairs-only view."""
    pairs = links.select("u", "v").distinct()
    left = pairs.join(occ.select(F.col("uri").alias("u"), F.col("dataset_id").alias("x")), "u").join(occ.select(F.col("uri").alias("v"), F.col("dataset_id").alias("y")), "v")
    return left.where("x != y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "u", "v").distinct().groupBy("a", "b").agg(F.count("*").alias("links"))


def bridge_graph(occ: DataFrame, links: DataFrame, catalog: DataFrame | None) -> DataFrame:
    """(a, b, links, common): stated links and common objects of each connected pair; 0 where only one is known."""
    common = connected_sets(occ, catalog, 2).select(F.split("ids", ",")[0].cast("int").alias("a"), F.split("ids", ",")[1].cast("int").alias("b"), "common")
    zero = F.lit(0).cast("long")
    return common.join(pair_bridges(occ, links), ["a", "b"], "full_outer").select("a", "b", F.coalesce("links", zero).alias("links"), F.coalesce("common", zero).alias("common"))


def lattice_to_json(nodes: DataFrame, edges: DataFrame) -> str:
    """Nodes and edges of a small lattice as JSON."""
    return json.dumps({"nodes": [r.asDict() for r in nodes.orderBy("level", "mask").collect()], "edges": [r.asDict() for r in edges.orderBy("src", "dst").collect()]})


def lattice_to_dot(nodes: DataFrame, edges: DataFrame, names: list[str]) -> str:
    """A small lattice as a graph for drawing tools."""
    title = lambda m: ",".join(names[i] for i in range(len(names)) if m >> i & 1)
    rows = [f'  n{r["mask"]} [label="{title(r["mask"])}: {r["common"]}"];' for r in nodes.orderBy("level", "mask").collect()]
    rows += [f"  n{r['src']} -> n{r['dst']};" for r in edges.orderBy("src", "dst").collect()]
    return "\n".join(["digraph lattice {", *rows, "}"])


def as_statements(lattice: DataFrame, ids: list[int], base: str = "urn:linkmesh:") -> DataFrame:
    """(value): a lattice as N-Triples, one set of datasets a node with its members and count."""
    node = F.concat(F.lit(f"<{base}set/"), F.col("mask").cast("string"), F.lit(">"))
    member: Column = F.transform(F.split(masks.as_ids(F.col("mask"), ids), ","), lambda d: F.concat(node, F.lit(f" <{base}member> <{base}dataset/"), d, F.lit("> .")))
    count = F.concat(node, F.lit(f" <{base}commonObjects> \""), F.col("common").cast("string"), F.lit('"^^<http://www.w3.org/2001/XMLSchema#integer> .'))
    return lattice.select(F.explode(F.concat(member, F.array(count))).alias("value"))


def lattice_diff(before: DataFrame, after: DataFrame) -> DataFrame:
    """(mask, before, after, delta) of nodes whose count differs between two lattices."""
    zero = F.lit(0).cast("long")
    both = before.select("mask", F.col("common").alias("x")).join(after.select("mask", F.col("common").alias("y")), "mask", "full_outer")
    out = both.select("mask", F.coalesce("x", zero).alias("before"), F.coalesce("y", zero).alias("after"))
    return out.where("before != after").withColumn("delta", F.col("after") - F.col("before"))
