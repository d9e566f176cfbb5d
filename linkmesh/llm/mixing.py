"""Mixing sources to target weights by capped water-filling.

The mix as a whole has ``share`` times the words of the corpus. Sources get it by weight;
no source may pass ``max_epochs`` times its own size, and what it would get above that goes
to the others by weight, until none is above. Ordered by size over weight, the capped
sources are a prefix, so the whole process is one running sum over the table of sources.

A source with target t and size s is repeated whole floor(t / s) times; of the rest a
seeded choice of documents is taken once more. The choice orders documents by a hash of
seed and id and takes them while the running size stays within the rest. The order is cut
into buckets of about a thousand documents; sums of buckets tell which are in, which are
out, and only the one bucket at the border is looked at in order; there one more document,
the one whose size is nearest to the gap that is left, is taken if that narrows the gap.
No task ever holds a whole source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkmesh.llm.common import table, word_count
from linkmesh.staging import Stage

WEIGHTS = (5, 2, 1)


def spread(seed: int, *cols: str) -> Column:
    """A number in [0, 2**60) from seed and columns, the same in any SQL engine."""
    text = F.concat_ws("|", F.lit(str(seed)), *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in cols])
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def source_targets(sizes: DataFrame, source: str, size: str, weights: tuple[int, ...] = WEIGHTS, share: tuple[int, int] = (3, 2), max_epochs: int = 2) -> DataFrame:
    """(source, source_size, n_docs, weight, target) by water-filling.

    ``sizes`` has one row per document. Sources are ordered by code point, null last, and
    take ``weights`` in turn. ``share`` is a fraction (numerator, denominator). Sums are
    exact integers until the last division.
    """
    num, den = share
    per = sizes.groupBy(F.col(source).alias("source")).agg(F.sum(size).alias("source_size"), F.count("*").alias("n_docs"))
    place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    per = per.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), (place % len(weights) + 1).cast("int")).cast("long"))
    by_ratio = Window.orderBy((F.col("source_size") / F.col("weight")), F.col("source").asc_nulls_last())
    below = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    here_on = by_ratio.rowsBetween(0, Window.unboundedFollowing)
    whole = Window.partitionBy()
    per = per.withColumns({"total": F.sum("source_size").over(whole), "before": F.coalesce(F.sum("source_size").over(below), F.lit(0)), "weights": F.sum("weight").over(here_on)})
    # A source is capped if, with all lower ratios capped, its part of what is left passes its cap.
    left = F.col("total") * num - F.col("before") * (max_epochs * den)
    over = F.col("weight") * left >= F.col("source_size") * (max_epochs * den) * F.col("weights")
    per = per.withColumn("capped", over)
    free = per.where("not capped").agg(F.sum("weight").alias("free_weight"))
    held = per.where("capped").agg(F.coalesce(F.sum("source_size"), F.lit(0)).alias("held"))
    per = per.crossJoin(F.broadcast(free)).crossJoin(F.broadcast(held))
    level = F.col("weight") * (F.col("total") * num - F.col("held") * (max_epochs * den)) / (F.col("free_weight") * den)
    target = F.when(F.col("capped"), F.col("source_size").cast("double") * max_epochs).otherwise(level)
    return per.select("source", "source_size", "n_docs", "weight", F.coalesce(target, F.lit(0.0)).cast("double").alias("target"))


def mix_sources(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[int, ...] = WEIGHTS, share: tuple[int, int] = (3, 2), max_epochs: int = 2, seed: int = 17) -> DataFrame:
    """Per document: id, source, size, source_size, target (its source's), repeats, taken.

    Null text has size 0; such documents are taken or not like others, at no cost. Rows
    with the same id, source and size are interchangeable. Documents of a source whose
    sizes are all 0 have target 0. An empty table gives an empty result.
    """
    sized = docs.select(docs[id_col].alias("id"), docs[source_col].cast("string").alias("source"), docs[text_col].cast("string").alias("text"))
    stage = Stage(docs.sparkSession, "mixing")
    sized = stage.put(sized.select("id", "source", word_count("text").alias("size"), spread(seed, "id").alias("u")), "sized")
    targets = source_targets(sized, "source", "size", weights, share, max_epochs)
    rest = F.col("target") - F.floor(F.col("target") / F.col("source_size")) * F.col("source_size")
    targets = targets.withColumns({"whole": F.coalesce(F.floor(F.col("target") / F.col("source_size")), F.lit(0)).cast("long"), "rest": F.coalesce(rest, F.lit(0.0)), "n_buckets": F.ceil(F.col("n_docs") / 1000.0).cast("long")})
    targets = stage.put(targets, "targets")
    same = F.col("t_source").eqNullSafe(F.col("source"))
    per_source = F.broadcast(targets.withColumnRenamed("source", "t_source")) if targets.count() <= 1_000_000 else targets.withColumnRenamed("source", "t_source")
    placed = sized.join(per_source, same).drop("t_source")
    placed = placed.withColumn("bucket", F.floor(F.col("u") / F.lit(float(1 << 60)) * F.col("n_buckets")))
    sums = placed.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size"), F.max("rest").alias("rest"))
    span = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("ahead", F.coalesce(F.sum("bucket_size").over(span), F.lit(0)))
    border = sums.where((F.col("ahead") <= F.col("rest")) & (F.col("ahead") + F.col("bucket_size") > F.col("rest"))).groupBy(F.col("source").alias("b_source")).agg(F.min(F.struct("bucket", "ahead")).alias("edge"))
    border = border.select("b_source", F.col("edge.bucket").alias("edge"), F.col("edge.ahead").alias("ahead"))
    placed = placed.join(F.broadcast(border), F.col("b_source").eqNullSafe(F.col("source")), "left").drop("b_source")
    at_edge = placed.where(F.col("bucket") == F.col("edge"))
    run = Window.partitionBy("source", "bucket").orderBy("u", "id", "size").rowsBetween(Window.unboundedPreceding, -1)
    at_edge = at_edge.withColumn("in", F.col("ahead") + F.coalesce(F.sum("size").over(run), F.lit(0)) + F.col("size") <= F.col("rest"))
    group = Window.partitionBy("source", "bucket")
    at_edge = at_edge.withColumn("gap", F.col("rest") - F.col("ahead") - F.sum(F.when(F.col("in"), F.col("size")).otherwise(0)).over(group))
    at_edge = at_edge.withColumn("off", F.when(F.col("in"), None).otherwise(F.abs(F.col("size") - F.col("gap"))))
    best = F.row_number().over(group.orderBy(F.col("off").asc_nulls_last(), "u", "id", "size"))
    at_edge = at_edge.withColumn("more", (F.col("in") | ((best == 1) & (F.col("off") < F.col("gap")))).cast("long")).drop("in", "gap", "off")
    clear = placed.where(F.col("edge").isNull() | (F.col("bucket") != F.col("edge")))
    clear = clear.withColumn("more", F.when(F.col("rest") <= 0, 0).otherwise((F.col("edge").isNull() | (F.col("bucket") < F.col("edge"))).cast("long")).cast("long"))
    out = clear.unionByName(at_edge).withColumn("repeats", F.col("whole") + F.col("more"))
    return out.select(F.col("id").alias(id_col), F.col("source").alias(source_col), "size", "source_size", "target", "repeats", (F.col("size") * F.col("repeats")).alias("taken"))


def op2_mixing(spark, sf_dir: str) -> DataFrame:
    """The mix of all ``documents``."""
    return mix_sources(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


#: DuckDB twin of the query, seed and shares included.
OP2_SQL = r"""
with sized as (
  select doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::bigint as size,
         ('0x' || substr(md5('17|' || coalesce(doc_id::varchar, '')), 1, 15))::bigint as u
  from documents),
per as (
  select source, sum(size)::bigint as source_size, count(*) as n_docs,
         (list_value(5, 2, 1))[((row_number() over (order by encode(source) nulls last) - 1) % 3 + 1)::int]::bigint as weight
  from sized group by source),
walk as (
  select *, sum(source_size) over ()::bigint as total,
         coalesce(sum(source_size) over (order by source_size / weight, encode(source) nulls last rows between unbounded preceding and 1 preceding), 0)::bigint as before,
         sum(weight) over (order by source_size / weight, encode(source) nulls last rows between current row and unbounded following)::bigint as weights
  from per),
judged as (select *, weight::hugeint * (total * 3 - before * 4) >= source_size::hugeint * 4 * weights as capped from walk),
aims as (
  select source, source_size, n_docs,
         coalesce(case when capped then source_size * 2.0::double
              else (weight * (total * 3 - 4 * (select coalesce(sum(source_size), 0) from judged where capped)))::double
                   / ((select sum(weight) from judged where not capped) * 2)::double end, 0.0::double)::double as target
  from judged),
placed as (
  select s.*, a.n_docs, a.source_size, a.target,
         case when a.source_size > 0 then floor(a.target / a.source_size)::bigint else 0 end as whole,
         case when a.source_size > 0 then a.target - floor(a.target / a.source_size) * a.source_size else 0.0 end as rest
  from sized s join aims a on s.source is not distinct from a.source),
marked as (select *, floor(u / 1152921504606846976.0::double * ceil(n_docs / 1000.0)) as bucket, sum(size) over (partition by source order by u, doc_id, size) as upto from placed),
kept as (select *, upto <= rest as fits, min(case when upto > rest then bucket end) over (partition by source) as edge from marked),
gaps as (select *, rest - coalesce(sum(case when fits then size end) over (partition by source), 0) as gap from kept),
offs as (select *, case when bucket = edge and not fits then abs(size - gap) end as away from gaps),
ranked as (select *, row_number() over (partition by source, bucket order by away nulls last, u, doc_id, size) as place from offs)
select doc_id, size, source_size, target,
       (size * (whole + case when rest > 0 and (fits or (bucket = edge and place = 1 and away < gap)) then 1 else 0 end))::bigint as taken
from ranked
"""
