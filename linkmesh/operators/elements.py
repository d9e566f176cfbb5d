"""Element index: for each object, the datasets that hold it; and its direct counts."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkmesh.functions import masks
from linkmesh.functions.uris import prefix_of
from linkmesh.operators import prefixes
from linkmesh.staging import Stage


#: Datasets up to this number are broadcast with their bits.
BROADCAST_DATASETS = 100_000


def with_elements(occ: DataFrame, catalog: DataFrame | None) -> DataFrame:
    """Occurrences with ``element``: the class of a linked URI, else the URI itself."""
    if catalog is None:
        return occ.withColumn("element", F.col("uri"))
    return occ.join(catalog, "uri", "left").withColumn("element", F.coalesce("class_id", "uri")).drop("class_id")


def build_element_index(occ: DataFrame, catalog: DataFrame | None = None, freq: DataFrame | None = None, method: str = "deferred", encoding: str | None = None, min_datasets: int = 2, bits: DataFrame | None = None, prefix: Column | None = None) -> DataFrame:
    """(element, mask, card) of elements in at least ``min_datasets`` datasets.

    deferred: group everything under shared prefixes, drop single ones afterwards (one
    shuffle). probe: unlinked URIs are kept only if a dataset higher in their prefix's
    posting list, up to the highest one, holds them as well.
    """
    bits = masks.with_bits(occ) if bits is None else bits
    # The catalog is joined once, here: later steps read class_id.
    if freq is not None:
        kept = prefixes.prune_exclusive(occ, freq, catalog, prefix, keep_class=True)
    elif catalog is not None:
        kept = occ.join(catalog, "uri", "left")
    else:
        kept = occ.withColumn("class_id", F.lit(None).cast("string"))
    if method == "probe":
        kept = _probed(kept, freq if freq is not None else prefixes.prefix_freq(occ, prefix), prefix)
    elif method != "deferred":
        raise ValueError(f"unknown method {method!r}")
    n = bits.count()
    rows = kept.join(F.broadcast(bits) if n <= BROADCAST_DATASETS else bits, "dataset_id").select(F.coalesce("class_id", "uri").alias("element"), "bit")
    out = masks.MaskCodec(n, encoding).build(rows, "element", "bit")
    return out.where(F.col("card") >= min_datasets)


def probe(occ: DataFrame, uris: DataFrame, dataset_id: int) -> DataFrame:
    """(uri, answer): whether one dataset holds each URI."""
    held = occ.where(F.col("dataset_id") == dataset_id).select("uri").distinct().withColumn("held", F.lit(True))
    return uris.select("uri").distinct().join(held, "uri", "left").select("uri", F.coalesce("held", F.lit(False)).alias("answer"))


def probe_filter(occ: DataFrame, freq: DataFrame, catalog: DataFrame | None, prefix: Column | None = None) -> DataFrame:
    """Linked occurrences, and those whose URI some dataset higher in the posting list answers for.

    A URI in several datasets has a lowest one whose probe hits a higher one. The probes of
    all ranks run as one join of each URI with the higher-ranked holders of its prefix.
    """
    own = occ.join(catalog, "uri", "left") if catalog is not None else occ.withColumn("class_id", F.lit(None).cast("string"))
    return _probed(own, freq, prefix).select("dataset_id", "uri")


def _probed(occ: DataFrame, freq: DataFrame, prefix: Column | None) -> DataFrame:
    """``probe_filter`` of occurrences (dataset_id, uri, class_id), with all their columns."""
    prefix = prefix_of(F.col("uri")) if prefix is None else prefix
    places = prefixes.ranked(freq).select("prefix", "dataset_id", "place")
    tagged = occ.select("dataset_id", "uri", "class_id").withColumn("prefix", prefix)
    ask = tagged.where("class_id is null").join(places, ["prefix", "dataset_id"]).select("prefix", "uri", "place")
    # Some probe hits if the URI has a holder below its highest one.
    hits = ask.groupBy("prefix", "uri").agg(F.min("place").alias("lo"), F.max("place").alias("hi")).where("lo < hi").select("uri").distinct()
    unlinked = tagged.where("class_id is null").join(hits, "uri", "left_semi")
    return tagged.where("class_id is not null").select("dataset_id", "uri", "class_id").unionAll(unlinked.select("dataset_id", "uri", "class_id"))


def walk_probes(occ: DataFrame, freq: DataFrame, prefix: Column | None = None) -> tuple[DataFrame, DataFrame]:
    """The probing build as a walk: (uri) that a probe finds in a second dataset, and one row (probes, uris, uris_per_probe).

    Datasets are scanned by id. A URI's first holder walks down the posting list of its
    prefix from the most frequent dataset to its own place, asks one dataset a round and
    stops at the first that answers. If none does, its next holder walks the same way and
    meets the first one. Each round is a join of the open walks with the occurrences of the
    datasets that they ask, so what was sent is counted, not derived; walks that ended leave.
    """
    prefix = prefix_of(F.col("uri")) if prefix is None else prefix
    stage = Stage(occ.sparkSession, "walk")
    places = stage.put(prefixes.ranked(freq).where("length > 1").select("prefix", "dataset_id", "place", "length"), "places")
    holders = occ.distinct().withColumn("prefix", prefix).join(places, ["prefix", "dataset_id"])
    first_two = F.slice(F.array_sort(F.collect_list(F.struct("dataset_id", "place"))), 1, 2)
    uris = stage.put(holders.groupBy("prefix", "uri", "length").agg(first_two.alias("w")), "uris")
    asked = stage.put(holders.select("prefix", F.col("uri").alias("held"), F.col("place").alias("at")), "answers")
    longest = places.agg(F.max("length")).first()[0] or 0
    sent, found = 0, []
    walks = uris.select("prefix", "uri", "length", F.col("w")[0]["place"].alias("own"), "w")
    for turn in (0, 1):
        for step in range(longest - 1):
            walks = stage.put(walks.where(F.col("length") - 1 - step > F.col("own")), f"open{turn}-{step}")
            n = walks.count()
            if not n:
                break
            sent += n
            here = walks.withColumn("at", F.col("length") - 1 - step)
            match = [here.prefix == asked.prefix, here.uri == asked.held, here["at"] == asked["at"]]
            found.append(stage.put(here.join(asked, match, "left_semi").select("uri"), f"hits{turn}-{step}"))
            walks = here.join(asked, match, "left_anti").drop("at")
        # Who found nothing hands over to the next holder, if there is one.
        hit = reduce(DataFrame.unionAll, found) if found else uris.limit(0).select("uri")
        rest = uris.where(F.size("w") > 1).join(hit, "uri", "left_anti")
        walks = rest.select("prefix", "uri", "length", F.col("w")[1]["place"].alias("own"), "w")
    total = uris.agg(F.lit(sent).cast("long").alias("probes"), F.count("*").alias("uris"))
    return hit, total.withColumn("uris_per_probe", F.round(F.col("uris") / F.col("probes"), 6))


def probe_count(occ: DataFrame, freq: DataFrame, catalog: DataFrame | None = None, order: str | list[int] = "asc", prefix: Column | None = None) -> DataFrame:
    """One row (probes, uris, uris_per_probe) that the probing build sends, scanning datasets by id.

    With T datasets above a URI's highest holder: if that one is scanned first, its T probes
    miss and the next holder adds T + 1; if another is, T + 1 probes end with a hit; a URI
    of one dataset costs T.
    """
    prefix = prefix_of(F.col("uri")) if prefix is None else prefix
    rows = occ.distinct().withColumn("prefix", prefix)
    if catalog is not None:
        rows = rows.join(catalog.select("uri"), "uri", "left_anti")
    rows = rows.join(prefixes.ranked(freq, order).where("length > 1"), ["prefix", "dataset_id"])
    per = rows.groupBy("prefix", "uri").agg(F.count("*").alias("n"), F.max("place").alias("top"), F.max("length").alias("length"), F.min_by("place", "dataset_id").alias("first"))
    t = F.col("length") - 1 - F.col("top")
    cost = F.when(F.col("n") == 1, t).when(F.col("first") == F.col("top"), 2 * t + 1).otherwise(t + 1)
    return per.agg(F.coalesce(F.sum(cost), F.lit(0)).alias("probes"), F.count("*").alias("uris")).withColumn("uris_per_probe", F.round(F.col("uris") / F.col("probes"), 6))


def worst_case_probes(freq: DataFrame, order: str | list[int] = "asc") -> DataFrame:
    """One row (probes): every URI asks all datasets above its own in the posting list."""
    return prefixes.ranked(freq, order).agg(F.coalesce(F.sum(F.col("freq") * (F.col("length") - 1 - F.col("place"))), F.lit(0)).alias("probes"))


def choose_encoding(n: int, avg_datasets: float) -> str:
    """bitmap if it is the smaller of the two: average datasets over n / log2 n."""
    return "bitmap" if avg_datasets > n / math.log2(n) else "postings"


def index_bits(index: DataFrame, n: int) -> DataFrame:
    """One row (n, elements, ap, bitmap_bits, posting_bits, winner)."""
    log = math.log2(n)
    out = index.agg(F.count("*").alias("elements"), F.sum("card").alias("total"))
    size = F.round(F.col("total") * log, 6)
    return out.select(F.lit(n).cast("long").alias("n"), "elements", F.round(F.col("total") / F.col("elements"), 6).alias("ap"), (F.col("elements") * n).alias("bitmap_bits"), size.alias("posting_bits"), F.when(F.col("elements") * n < size, F.lit("bitmap")).otherwise(F.lit("postings")).alias("winner"))


def extend_element_index(index: DataFrame, new_occ: DataFrame, catalog: DataFrame | None, bits: DataFrame, singles: DataFrame | None = None, min_datasets: int = 2) -> tuple[DataFrame, DataFrame]:
    """Add occurrences to an index of long masks: (index, singles).

    ``singles`` holds the elements of one dataset so far, which the new rows may lift into
    the index; start from ``build_element_index(..., min_datasets=1)`` to have them.
    """
    held = index if singles is None else index.unionByName(singles)
    # Long masks have at most 63 datasets: the bits are few by definition.
    fresh = masks.MaskCodec(masks.LONG_BITS, "long").build(with_elements(new_occ, catalog).join(F.broadcast(bits), "dataset_id"), "element", "bit")
    merged = held.select("element", "mask").unionAll(fresh.select("element", "mask")).groupBy("element").agg(F.bit_or("mask").alias("mask")).withColumn("card", F.bit_count("mask"))
    return merged.where(F.col("card") >= min_datasets), merged.where(F.col("card") < min_datasets)


def element_index_stats(index: DataFrame, catalog: DataFrame | None = None) -> DataFrame:
    """One row: objects and URIs of the index, and of its part in three or more datasets."""
    sized = index.select("element", "card")
    if catalog is not None:
        sizes = catalog.groupBy(F.col("class_id").alias("element")).agg(F.count("*").alias("k"))
        sized = sized.join(sizes, "element", "left").select("card", F.coalesce("k", F.lit(1)).alias("k"))
    else:
        sized = sized.withColumn("k", F.lit(1))
    return sized.agg(F.count("*").alias("objects"), F.sum("k").alias("uris"), F.count_if(F.col("card") >= 3).alias("objects_3"), F.coalesce(F.sum(F.when(F.col("card") >= 3, F.col("k"))), F.lit(0)).alias("uris_3"))


def direct_counts(index: DataFrame) -> DataFrame:
    """(mask, card, cnt): elements whose datasets are exactly the mask."""
    return index.groupBy("mask").agg(F.first("card").alias("card"), F.count("*").alias("cnt"))
