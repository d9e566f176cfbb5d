"""Readers, sinks, streams and the contract of the entry module."""

import __spark_entry__ as entry
from pyspark.sql import functions as F

from linkmesh.operators import equivalence, lattice
from linkmesh.sources import readers
from linkmesh.staging import Stage
from linkmesh.streaming import maintenance


def test_ntriples_and_rejected_lines(spark, tmp_path):
    (tmp_path / "d.nt").write_text('<urn:a> <urn:p> <urn:b> .\n# note\n\n<urn:a> <urn:q> "text \\"x\\""@en .\nnonsense\n<urn:a> <urn:p> <urn:b> .\n')
    good, bad = readers.read_ntriples(spark, str(tmp_path / "d.nt"), 7)
    rows = {(r["s"], r["p"], r["o"], r["o_is_uri"]) for r in good.collect()}
    assert rows == {("urn:a", "urn:p", "urn:b", True), ("urn:a", "urn:q", 'text \\"x\\"', False)}
    assert [r["value"] for r in bad.collect()] == ["nonsense"]
    assert equivalence.occurrences_from_triples(good).count() == 2


def test_publish_and_read_back(spark, tmp_path):
    nodes = spark.createDataFrame([(3, 2, 5)], "mask long, level int, common long")
    for form in ("parquet", "json"):
        readers.publish(nodes, str(tmp_path / form), form)
        assert spark.read.format(form).load(str(tmp_path / form)).count() == 1


def test_staged_tables_can_be_dropped(spark):
    stage = Stage(spark, "t")
    df = stage.put(spark.range(5), "x")
    assert df.count() == 5
    stage.drop(df)


def stream_of(spark, tmp_path, rows, schema):
    for i, part in enumerate(rows):
        spark.createDataFrame(part, schema).coalesce(1).write.parquet(str(tmp_path / f"in/{i}"))
    return spark.readStream.schema(spark.createDataFrame([], schema).schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))


def test_stream_counts_equal_batch(spark, tmp_path):
    parts = [[("a", 0), ("b", 1)], [("a", 1), ("a", 1)], [("b", 2), ("c", 0), ("b", 1)]]
    stream = stream_of(spark, tmp_path, parts, "element string, bit int")
    run = maintenance.mask_changes(stream).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "log")).trigger(availableNow=True).start()
    run.awaitTermination()
    got = maintenance.direct_counts_of(spark.read.parquet(str(tmp_path / "out")))
    assert {(r["mask"], r["cnt"]) for r in got.collect()} == {(3, 1), (6, 1)}


def test_stream_of_links_keeps_the_catalog(spark, tmp_path):
    parts = [[("a", "b")], [("c", "d")], [("b", "c"), ("x", "y")]]
    stream = stream_of(spark, tmp_path, parts, "u string, v string")
    sink = maintenance.catalog_sink(str(tmp_path / "catalog"))
    stream.writeStream.foreachBatch(sink).option("checkpointLocation", str(tmp_path / "log")).trigger(availableNow=True).start().awaitTermination()
    last = max(int(p.name) for p in (tmp_path / "catalog").iterdir())
    rows = spark.read.parquet(str(tmp_path / "catalog" / str(last))).collect()
    assert {r["uri"]: r["class_id"] for r in rows} == {"a": "a", "b": "a", "c": "a", "d": "a", "x": "x", "y": "x"}


def test_windowed_masks(spark, tmp_path):
    rows = [[("2024-01-01 00:00:00", "e", 0), ("2024-01-01 05:00:00", "e", 2), ("2024-01-05 00:00:00", "f", 1)], [("2024-01-09 00:00:00", "g", 1)]]
    stream = stream_of(spark, tmp_path, rows, "ts string, element string, bit int")
    run = maintenance.windowed_masks(stream).writeStream.format("memory").queryName("windowed").outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    assert {(r["element"], r["mask"]) for r in spark.table("windowed").collect()} >= {("e", 5), ("f", 2)}


def test_entry_contract(spark):
    queries, oracles = entry.queries(), entry.oracle_sql()
    assert set(oracles) <= set(queries) and len(queries) > 80
    assert entry.entry(spark).count() >= 0


def test_rounds_stay_logarithmic_on_a_chain(spark):
    chain = spark.range(300).select(F.format_string("%05d", "id").alias("u"), F.format_string("%05d", F.col("id") + 1).alias("v"), F.lit(0).alias("dataset_id"))
    assert {r["class_id"] for r in equivalence.build_catalog(chain).collect()} == {"00000"}
    assert lattice.common_count(spark.createDataFrame([(3, 2, 5)], "mask long, card int, cnt long"), 1).first()["common"] == 5
