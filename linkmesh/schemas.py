"""Fixed schemas of the engine's tables."""

from __future__ import annotations

from pyspark.sql import types as T

DATASETS = T.StructType([T.StructField("dataset_id", T.IntegerType()), T.StructField("name", T.StringType()), T.StructField("domain", T.StringType()), T.StructField("bit", T.IntegerType())])
TRIPLES = T.StructType([T.StructField("dataset_id", T.IntegerType()), T.StructField("s", T.StringType()), T.StructField("p", T.StringType()), T.StructField("o", T.StringType()), T.StructField("o_is_uri", T.BooleanType())])
OCCURRENCES = T.StructType([T.StructField("dataset_id", T.IntegerType()), T.StructField("uri", T.StringType())])
LINKS = T.StructType([T.StructField("dataset_id", T.IntegerType()), T.StructField("u", T.StringType()), T.StructField("v", T.StringType())])
CATALOG = T.StructType([T.StructField("uri", T.StringType()), T.StructField("class_id", T.StringType())])
DIRECT_COUNTS = T.StructType([T.StructField("mask", T.LongType()), T.StructField("card", T.IntegerType()), T.StructField("cnt", T.LongType())])
LATTICE = T.StructType([T.StructField("mask", T.LongType()), T.StructField("level", T.IntegerType()), T.StructField("common", T.LongType())])
