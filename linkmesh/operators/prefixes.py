"""Prefix index: which datasets use a namespace, and how often."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkmesh.functions.uris import prefix_of

#: Prefixes up to this number are broadcast; beyond, joins shuffle.
BROADCAST_PREFIXES = 500_000


def prefix_freq(occ: DataFrame, prefix: Column | None = None) -> DataFrame:
    """(prefix, dataset_id, freq): distinct URIs of a dataset under a prefix."""
    prefix = prefix_of(F.col("uri")) if prefix is None else prefix
    return occ.distinct().groupBy(prefix.alias("prefix"), "dataset_id").agg(F.count("*").alias("freq"))


def build_prefix_index(occ: DataFrame, order: str | list[int] = "asc", seed: int = 1, prefix: Column | None = None) -> DataFrame:
    """(prefix, postings): datasets of each prefix with their frequencies.

    order: asc or desc by frequency, random (seeded), or a list of dataset ids. Ties go by
    dataset id.
    """
    freq = prefix_freq(occ, prefix)
    return freq.groupBy("prefix").agg(F.sort_array(F.collect_list(F.struct(*_rank(order, seed), "dataset_id", "freq"))).alias("x")).select("prefix", F.transform("x", lambda s: F.struct(s["freq"].alias("freq"), s["dataset_id"].alias("dataset_id"))).alias("postings"))


def _rank(order: str | list[int], seed: int) -> list[Column]:
    if order == "asc":
        return [F.col("freq").alias("rank")]
    if order == "desc":
        return [(-F.col("freq")).alias("rank")]
    if order == "random":
        return [F.xxhash64("dataset_id", F.lit(seed)).alias("rank")]
    place = F.array_position(F.array(*[F.lit(d) for d in order]), F.col("dataset_id"))
    return [place.alias("rank")]


def ranked(freq: DataFrame, order: str | list[int] = "asc", seed: int = 1) -> DataFrame:
    """``freq`` with the place (from 0) of each dataset in its prefix's posting list, and its length."""
    group = Window.partitionBy("prefix")
    return freq.withColumns({"place": F.row_number().over(group.orderBy(*_rank(order, seed), "dataset_id")) - 1, "length": F.count("*").over(group)})


def shared_prefixes(freq: DataFrame) -> DataFrame:
    """Prefixes of more than one dataset, broadcast while they are few."""
    out = freq.groupBy("prefix").agg(F.count("*").alias("n")).where("n > 1").select("prefix")
    return F.broadcast(out) if out.count() <= BROADCAST_PREFIXES else out


def dsets_upper_bound(index: DataFrame, uris: DataFrame, prefix: Column | None = None) -> DataFrame:
    """(uri, bound): no URI is in more datasets than its prefix."""
    prefix = prefix_of(F.col("uri")) if prefix is None else prefix
    return uris.withColumn("prefix", prefix).join(index, "prefix", "left").select("uri", F.coalesce(F.size("postings"), F.lit(0)).alias("bound"))


def candidate_datasets(index: DataFrame, uris: DataFrame, prefix: Column | None = None) -> DataFrame:
    """(uri, dataset_id): datasets that may hold each URI."""
    prefix = prefix_of(F.col("uri")) if prefix is None else prefix
    return uris.withColumn("prefix", prefix).join(index, "prefix").select("uri", F.explode("postings").alias("p")).select("uri", F.col("p.dataset_id").alias("dataset_id"))


def prune_exclusive(occ: DataFrame, freq: DataFrame, catalog: DataFrame | None = None, prefix: Column | None = None, keep_class: bool = False) -> DataFrame:
    """Occurrences that may be shared: linked URIs, and those whose prefix has several datasets.

    ``keep_class``: with ``class_id``, null where a URI is in no link, so that no later step
    joins the catalog again.
    """
    prefix = prefix_of(F.col("uri")) if prefix is None else prefix
    tagged = occ.withColumn("prefix", prefix).join(shared_prefixes(freq).withColumn("shared", F.lit(True)), "prefix", "left")
    if catalog is not None:
        tagged = tagged.join(catalog, "uri", "left").where("shared or class_id is not null")
    else:
        tagged = tagged.where("shared").withColumn("class_id", F.lit(None).cast("string"))
    return tagged.select("dataset_id", "uri", *(["class_id"] if keep_class else []))


def exclude_prefixes(occ: DataFrame, stop: list[str], prefix: Column | None = None) -> DataFrame:
    """Occurrences outside popular vocabularies."""
    prefix = prefix_of(F.col("uri")) if prefix is None else prefix
    return occ.where(~prefix.isin(stop))


def prefix_savings(occ: DataFrame, prefix: Column | None = None) -> DataFrame:
    """One row: prefixes and distinct URIs, those in one dataset's namespace only, and percents."""
    prefix = prefix_of(F.col("uri")) if prefix is None else prefix
    per = occ.groupBy(prefix.alias("prefix"), "uri").agg(F.min("dataset_id").alias("lo"), F.max("dataset_id").alias("hi"))
    per = per.groupBy("prefix").agg(F.count("*").alias("uris"), (F.min("lo") == F.max("hi")).alias("one"))
    out = per.agg(F.count("*").alias("prefixes"), F.count_if("one").alias("exclusive_prefixes"), F.sum("uris").alias("uris"), F.sum(F.when(F.col("one"), F.col("uris")).otherwise(0)).alias("exclusive_uris"))
    return out.withColumns({"prefix_pct": F.round(100 * F.col("exclusive_prefixes") / F.col("prefixes"), 6), "uri_pct": F.round(100 * F.col("exclusive_uris") / F.col("uris"), 6)})


def avg_prefixes_per_dataset(freq: DataFrame) -> DataFrame:
    """One row (datasets, avg_prefixes)."""
    return freq.groupBy("dataset_id").agg(F.count("*").alias("n")).agg(F.count("*").alias("datasets"), F.round(F.sum("n") / F.count("*"), 6).alias("avg_prefixes"))


def resolve_unstored(index: DataFrame, occ: DataFrame, uris: DataFrame, prefix: Column | None = None) -> DataFrame:
    """(uri, dataset_id) of URIs outside the element index.

    A prefix with one dataset settles it; otherwise candidates are probed, and one holds it
    if the URI occurs at all.
    """
    candidates = candidate_datasets(index, uris, prefix)
    alone = candidates.groupBy("uri").agg(F.count("*").alias("n"), F.min("dataset_id").alias("dataset_id"))
    settled = alone.where("n = 1").select("uri", "dataset_id")
    open_ones = candidates.join(alone.where("n > 1").select("uri"), "uri", "left_semi")
    return settled.unionAll(open_ones.join(occ.distinct(), ["uri", "dataset_id"], "left_semi").select("uri", "dataset_id"))
