"""The measured quantities, straight from their definitions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.operators.elements import with_elements
from linkmesh.operators.equivalence import build_catalog, links_of


def common_uris(occ: DataFrame, datasets: list[int], catalog: DataFrame | None = None) -> DataFrame:
    """(uri): URIs in all these datasets; with a catalog, URIs that themselves or by an equivalent are.

    Without a catalog identity is by string. With one, every member of a common class counts,
    wherever it occurs.
    """
    rows = with_elements(occ, catalog).where(F.col("dataset_id").isin(datasets))
    common = rows.groupBy("element").agg(F.count_distinct("dataset_id").alias("n")).where(F.col("n") == len(set(datasets))).select("element")
    if catalog is None:
        return common.select(F.col("element").alias("uri"))
    members = common.join(catalog.withColumnRenamed("class_id", "element"), "element")
    return members.select("uri").unionAll(common.join(catalog.select(F.col("uri").alias("element")), "element", "left_anti").select(F.col("element").alias("uri")))


def datasets_of(occ: DataFrame, uris: DataFrame, catalog: DataFrame | None = None) -> DataFrame:
    """(uri, dataset_id): datasets that hold each URI, or with a catalog an equivalent of it."""
    wanted = with_elements(uris.select("uri").distinct(), catalog)
    held = with_elements(occ, catalog).select("element", "dataset_id").distinct()
    return wanted.join(held, "element").select("uri", "dataset_id")


def count_objects(occ: DataFrame, links: DataFrame | None, scope: str | list[int] = "global", catalog: DataFrame | None = None) -> DataFrame:
    """Real-world objects: classes, and URIs in no link.

    local: (dataset_id, rwo), each dataset closed by its own links only; global: (dataset_id,
    rwo) under the closure of all links; a list of datasets: one row (rwo) for all of them
    under their own links.
    """
    if scope == "local":
        key = lambda c: F.concat_ws("\x1f", F.col("dataset_id").cast("string"), F.col(c))
        own = links.select(key("u").alias("u"), key("v").alias("v")) if links is not None else None
        rows = occ.withColumn("uri", key("uri"))
        rows = with_elements(rows, build_catalog(own) if own is not None else None)
        return rows.groupBy("dataset_id").agg(F.count_distinct("element").alias("rwo"))
    if scope == "global":
        catalog = build_catalog(links) if catalog is None and links is not None else catalog
        return with_elements(occ, catalog).groupBy("dataset_id").agg(F.count_distinct("element").alias("rwo"))
    some = occ.where(F.col("dataset_id").isin(scope))
    catalog = build_catalog(links_of(links, scope)) if links is not None else None
    return with_elements(some, catalog).agg(F.count_distinct("element").alias("rwo"))


def check_inclusions(occ: DataFrame, catalog: DataFrame, datasets: list[int]) -> DataFrame:
    """Common URIs by string that are not common by class; always empty."""
    return common_uris(occ, datasets).exceptAll(common_uris(occ, datasets, catalog).distinct())


def check_dataset_inclusions(occ: DataFrame, catalog: DataFrame) -> DataFrame:
    """(uri, dataset_id) of datasets that hold a URI by string but not by class; always empty."""
    uris = occ.select("uri").distinct()
    return datasets_of(occ, uris).distinct().exceptAll(datasets_of(occ, uris, catalog).distinct())


def check_object_identity(occ: DataFrame, catalog: DataFrame) -> DataFrame:
    """One row (objects, uris, linked, classes, holds): objects = uris - linked + classes."""
    uris = occ.select("uri").distinct()
    objects = with_elements(occ, catalog).agg(F.count_distinct("element").alias("objects"))
    sizes = catalog.join(uris, "uri", "left_semi").agg(F.count("*").alias("linked"), F.count_distinct("class_id").alias("classes"))
    return objects.crossJoin(uris.agg(F.count("*").alias("uris"))).crossJoin(sizes).withColumn("holds", F.col("objects") == F.col("uris") - F.col("linked") + F.col("classes"))
