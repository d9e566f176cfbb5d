"""Readers and writers of triples, links, occurrences and measurements."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkmesh import schemas

_NTRIPLE = r'^\s*<([^>]*)>\s+<([^>]*)>\s+(?:<([^>]*)>|"((?:[^"\\]|\\.)*)"(?:\^\^<[^>]*>|@[A-Za-z0-9-]+)?)\s*\.\s*$'


def read_ntriples(spark: SparkSession, path: str, dataset_id: int) -> tuple[DataFrame, DataFrame]:
    """(triples, rejected): lines of an N-Triples dump, and those that are none (blank lines and comments aside)."""
    text = spark.read.text(path).where("trim(value) != '' and not startswith(ltrim(value), '#')")
    good = text.where(F.col("value").rlike(_NTRIPLE))
    part = lambda i: F.regexp_extract("value", _NTRIPLE, i)
    is_uri = F.col("value").rlike(r"^\s*<[^>]*>\s+<[^>]*>\s+<")
    triples = good.select(F.lit(dataset_id).alias("dataset_id"), part(1).alias("s"), part(2).alias("p"), F.when(is_uri, part(3)).otherwise(part(4)).alias("o"), is_uri.alias("o_is_uri"))
    return triples.distinct(), text.where(~F.col("value").rlike(_NTRIPLE))


def read_links(spark: SparkSession, path: str, sep: str = "\t") -> DataFrame:
    """Links of a delimited file (dataset_id, u, v)."""
    return spark.read.schema(schemas.LINKS).csv(path, sep=sep)


def read_occurrences(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Occurrences (dataset_id, uri) of Parquet, JSON or CSV files."""
    return spark.read.schema(schemas.OCCURRENCES).format(form).load(path).where("uri is not null").distinct()


def write_index(index: DataFrame, table: str, buckets: int = 64) -> None:
    """Save an element index bucketed by element, so that later joins on it do not shuffle it."""
    index.write.mode("overwrite").bucketBy(buckets, "element").sortBy("element").saveAsTable(table)


def publish(lattice: DataFrame, path: str, form: str = "parquet") -> None:
    """Write measurements: parquet and json by level, or N-Triples text (column value)."""
    if form == "ntriples":
        lattice.select("value").write.mode("overwrite").text(path)
    else:
        lattice.write.mode("overwrite").partitionBy("level").format(form).save(path)
