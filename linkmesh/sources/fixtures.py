"""Collections of datasets on the given tables, each with its DuckDB twin.

Every fixture gives occurrences (dataset_id, uri), and links (dataset_id, u, v) where it
has any. A link is asserted by each dataset that holds its left end; both ends of a link
then occur in that dataset.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


class Fixture(NamedTuple):
    occ: DataFrame
    links: DataFrame | None


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def part_links(spark: SparkSession, sf_dir: str, kind: str = "A") -> DataFrame:
    """Links (dataset_id, u, v) from each part to the next one with the same attributes.

    A: brand and size; B: name, type and size; AB: both; PATH: brand.
    """
    part = read(spark, sf_dir, "part").withColumn("uri", F.concat_ws("/", "p_brand", F.col("p_partkey").cast("string")))
    keys = {"A": ["p_brand", "p_size"], "B": ["p_name", "p_type", "p_size"], "PATH": ["p_brand"]}
    if kind == "AB":
        return part_links(spark, sf_dir, "A").unionAll(part_links(spark, sf_dir, "B")).distinct()
    after = F.lead("uri").over(Window.partitionBy(*keys[kind]).orderBy("p_partkey"))
    return part.select(F.lit(0).alias("dataset_id"), F.col("uri").alias("u"), after.alias("v")).where("v is not null")


_PARTS = "part_uris as (select *, p_brand || '/' || p_partkey as uri from part)"
_NEXT = "select 0 as dataset_id, uri as u, lead(uri) over (partition by {keys} order by p_partkey) as v from part_uris"
PART_LINKS_SQL = {
    "A": f"{_PARTS}, links as (select * from ({_NEXT.format(keys='p_brand, p_size')}) where v is not null)",
    "B": f"{_PARTS}, links as (select * from ({_NEXT.format(keys='p_name, p_type, p_size')}) where v is not null)",
    "PATH": f"{_PARTS}, links as (select * from ({_NEXT.format(keys='p_brand')}) where v is not null)",
    "AB": f"{_PARTS}, links as (select distinct * from (({_NEXT.format(keys='p_brand, p_size')}) union all ({_NEXT.format(keys='p_name, p_type, p_size')})) where v is not null)",
}


def _asserted(occ: DataFrame, part: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Links asserted by the datasets that hold their left end, and occurrences with both ends."""
    links = part.select("u", "v").join(occ.select("dataset_id", F.col("uri").alias("u")).distinct(), "u").select("dataset_id", "u", "v")
    ends = occ.unionAll(links.select("dataset_id", F.col("v").alias("uri")))
    return ends.distinct(), links


_ASSERTED_SQL = """
    {base},
    links as (select distinct b.dataset_id, l.u, l.v from base b join (
        select * from (select uri as u, lead(uri) over (partition by p_brand, p_size order by p_partkey) as v from part_uris) where v is not null) l on l.u = b.uri),
    occ as (select dataset_id, uri from base union select dataset_id, v from links)"""


def _supply(spark: SparkSession, sf_dir: str, least: int, key: str) -> Fixture:
    items = read(spark, sf_dir, "lineitem").where((F.col("l_returnflag") == "R") & (F.col("l_quantity") >= least)).select("l_partkey", "l_suppkey")
    if key != "l_suppkey":
        supplier = read(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
        items = items.join(supplier, items.l_suppkey == supplier.s_suppkey)
    if key == "n_regionkey":
        nation = read(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
        items = items.join(nation, items.s_nationkey == nation.n_nationkey)
    part = read(spark, sf_dir, "part").select("p_partkey", "p_brand")
    occ = items.join(part, items.l_partkey == part.p_partkey).select(F.col(key).cast("int").alias("dataset_id"), F.concat_ws("/", "p_brand", F.col("p_partkey").cast("string")).alias("uri")).distinct()
    occ, links = _asserted(occ, part_links(spark, sf_dir, "A"))
    return Fixture(occ, links)


def supply(spark: SparkSession, sf_dir: str) -> Fixture:
    """Suppliers as datasets, returned parts as objects: many datasets, and a closure that gains pairs."""
    return _supply(spark, sf_dir, 49, "l_suppkey")


def nations(spark: SparkSession, sf_dir: str) -> Fixture:
    return _supply(spark, sf_dir, 45, "s_nationkey")


def regions(spark: SparkSession, sf_dir: str) -> Fixture:
    """Five datasets: the full lattice."""
    return _supply(spark, sf_dir, 40, "n_regionkey")


def lines(spark: SparkSession, sf_dir: str, linked: bool = True) -> Fixture:
    """Sources as datasets, lines as objects: many lines in one source only."""
    docs = read(spark, sf_dir, "documents").where("source is not null and text is not null")
    rows = docs.select(F.regexp_extract("source", r"([0-9]+)", 1).cast("int").alias("dataset_id"), "lang", F.explode(F.split("text", "\n")).alias("line"))
    rows = rows.withColumn("line", F.trim("line")).where("line != ''")
    first = F.lower(F.substring_index("line", " ", 1))
    rows = rows.withColumns({"uri": F.concat_ws("/", "lang", first, F.md5("line")), "folded": F.regexp_replace(F.lower("line"), "[^a-z0-9]", "")})
    occ = rows.select("dataset_id", "uri").distinct()
    links = None
    if linked:
        same = rows.where(F.length("folded") >= 8).select("folded", "uri").distinct()
        # A folded line with one spelling has no link: the window sees shared lines only.
        several = same.groupBy("folded").agg(F.count("*").alias("n")).where("n > 1").select("folded")
        same = same.join(several, "folded")
        after = F.lead("uri").over(Window.partitionBy("folded").orderBy("uri"))
        pairs = same.select(F.col("uri").alias("u"), after.alias("v")).where("v is not null")
        links = occ.join(pairs, occ.uri == pairs.u).select("dataset_id", "u", "v")
        occ = occ.unionAll(links.select("dataset_id", F.col("v").alias("uri"))).distinct()
    return Fixture(occ, links)


def orders(spark: SparkSession, sf_dir: str) -> Fixture:
    """Nations as datasets, orders as objects: many masks."""
    items = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    supplier = read(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    key = F.col("l_orderkey")
    uri = F.concat_ws("/", F.floor(key / 100).cast("string"), key.cast("string"))
    occ = items.join(supplier, items.l_suppkey == supplier.s_suppkey).select(F.col("s_nationkey").cast("int").alias("dataset_id"), uri.alias("uri")).distinct()
    return Fixture(occ, None)


def events(spark: SparkSession, sf_dir: str) -> Fixture:
    """Event types as datasets (numbered by name), users of a day as objects."""
    rows = read(spark, sf_dir, "events").where("event_type is not null")
    names = rows.select("event_type").distinct().withColumn("dataset_id", (F.row_number().over(Window.orderBy("event_type")) - 1).cast("int"))
    uri = F.concat_ws("/", F.date_format("ts", "yyyy-MM-dd"), F.col("user_id").cast("string"))
    occ = rows.join(F.broadcast(names), "event_type").select("dataset_id", uri.alias("uri")).distinct()
    return Fixture(occ, None)


def words(spark: SparkSession, sf_dir: str) -> Fixture:
    """Sources as datasets, words as objects: every subset of 20 shares some."""
    docs = read(spark, sf_dir, "documents").where("source is not null and text is not null")
    rows = docs.select(F.regexp_extract("source", r"([0-9]+)", 1).cast("int").alias("dataset_id"), F.explode(F.split(F.lower("text"), "[^a-zà-ÿß]+")).alias("uri"))
    return Fixture(rows.where("uri != ''").distinct(), None)


def pages(spark: SparkSession, sf_dir: str) -> Fixture:
    """Hosts as datasets, links of their pages as objects; equal ones after folding are linked."""
    rows = read(spark, sf_dir, "pages")
    host = F.parse_url("url", F.lit("HOST"))
    hrefs = rows.select(host.alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("uri"))
    ids = hrefs.select("host").distinct().withColumn("dataset_id", (F.row_number().over(Window.orderBy("host")) - 1).cast("int"))
    occ = hrefs.join(F.broadcast(ids), "host").select("dataset_id", "uri").distinct()
    same = occ.select("uri").distinct().withColumn("folded", F.regexp_replace(F.lower("uri"), "[^a-z0-9à-ÿß]", "")).where("folded != ''")
    after = F.lead("uri").over(Window.partitionBy("folded").orderBy("uri"))
    pairs = same.select(F.col("uri").alias("u"), after.alias("v")).where("v is not null")
    links = occ.join(pairs, occ.uri == pairs.u).select("dataset_id", "u", "v")
    occ = occ.unionAll(links.select("dataset_id", F.col("v").alias("uri"))).distinct()
    return Fixture(occ, links)


#: Predicates of the triples fixture; the equivalence predicate is the engine's own name.
SAME_AS = "sameObject"


def triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The star schema as triples of 25 national datasets."""
    items = read(spark, sf_dir, "lineitem").where((F.col("l_returnflag") == "R") & (F.col("l_quantity") >= 45)).select("l_partkey", "l_suppkey")
    supplier = read(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    part = read(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_name", "p_retailprice")
    sold = items.join(supplier, items.l_suppkey == supplier.s_suppkey).join(part, items.l_partkey == part.p_partkey)
    sold = sold.select(F.col("s_nationkey").cast("int").alias("dataset_id"), F.concat(F.lit("part:"), F.col("p_brand"), F.lit("/"), F.col("p_partkey").cast("string")).alias("s"), "s_suppkey", "p_brand", "p_name", "p_retailprice")

    def of(frame: DataFrame, s, p: str, o, is_uri: bool) -> DataFrame:
        return frame.select("dataset_id", s.alias("s"), F.lit(p).alias("p"), o.alias("o"), F.lit(is_uri).alias("o_is_uri"))

    subject = F.col("s")
    nation = supplier.select(F.col("s_nationkey").cast("int").alias("dataset_id"), F.concat(F.lit("supplier:"), F.col("s_suppkey").cast("string")).alias("s"))
    links = nations(spark, sf_dir).links
    uri = lambda c: F.concat(F.lit("part:"), F.col(c))
    frames = [
        of(sold, subject, "suppliedBy", F.concat(F.lit("supplier:"), F.col("s_suppkey").cast("string")), True),
        of(sold, subject, "hasBrand", F.concat(F.lit("brand:"), F.col("p_brand")), True),
        of(sold, subject, "name", F.col("p_name"), False),
        of(sold, subject, "price", F.format_string("%.2f", "p_retailprice"), False),
        of(nation, subject, "inNation", F.concat(F.lit("nation:"), F.col("dataset_id").cast("string")), True),
        of(links, uri("u"), SAME_AS, uri("v"), True),
    ]
    out = frames[0]
    for f in frames[1:]:
        out = out.unionAll(f)
    return out.distinct()


TRIPLES_SQL = f"""{_PARTS},
    base as (select distinct s_nationkey::int as dataset_id, uri from lineitem join part_uris on p_partkey = l_partkey
        join supplier on s_suppkey = l_suppkey where l_returnflag = 'R' and l_quantity >= 45),
    links as (select distinct b.dataset_id, l.u, l.v from base b join (
        select * from (select uri as u, lead(uri) over (partition by p_brand, p_size order by p_partkey) as v from part_uris) where v is not null) l on l.u = b.uri),
    sold as (select s_nationkey::int as dataset_id, 'part:' || uri as s, s_suppkey, p_brand, p_name, p_retailprice from lineitem join part_uris on p_partkey = l_partkey
        join supplier on s_suppkey = l_suppkey where l_returnflag = 'R' and l_quantity >= 45),
    triples as (
        select dataset_id, s, 'suppliedBy' as p, 'supplier:' || s_suppkey as o, true as o_is_uri from sold
        union select dataset_id, s, 'hasBrand', 'brand:' || p_brand, true from sold
        union select dataset_id, s, 'name', p_name, false from sold
        union select dataset_id, s, 'price', printf('%.2f', p_retailprice), false from sold
        union select s_nationkey::int, 'supplier:' || s_suppkey, 'inNation', 'nation:' || s_nationkey, true from supplier
        union select dataset_id, 'part:' || u, '{SAME_AS}', 'part:' || v, true from links)"""


def _supply_sql(least: int, key: str) -> str:
    base = f"""{_PARTS},
    base as (select distinct {key}::int as dataset_id, uri from lineitem join part_uris on p_partkey = l_partkey
        join supplier on s_suppkey = l_suppkey join nation on n_nationkey = s_nationkey
        where l_returnflag = 'R' and l_quantity >= {least})"""
    return _ASSERTED_SQL.format(base=base)


_LINES_SQL = """
    raw as (select regexp_extract(source, '([0-9]+)', 1)::int as dataset_id, lang, trim(unnest(string_split(text, chr(10))), ' ') as line from documents),
    named as (select dataset_id, lang || '/' || lower(split_part(line, ' ', 1)) || '/' || md5(line) as uri, regexp_replace(lower(line), '[^a-z0-9]', '', 'g') as folded from raw where line <> ''),
    base as (select distinct dataset_id, uri from named),
    links as (select distinct b.dataset_id, l.u, l.v from base b join (
        select * from (select uri as u, lead(uri) over (partition by folded order by uri) as v from (select distinct folded, uri from named where length(folded) >= 8)) where v is not null) l on l.u = b.uri),
    occ as (select dataset_id, uri from base union select dataset_id, v from links)"""
#: DuckDB CTEs of each fixture, which end in occ(dataset_id, uri) and, where it has any, links(dataset_id, u, v).
SQL = {
    "supply": _supply_sql(49, "l_suppkey"),
    "nations": _supply_sql(45, "s_nationkey"),
    "regions": _supply_sql(40, "n_regionkey"),
    "lines": _LINES_SQL,
    "lines_unlinked": _LINES_SQL[: _LINES_SQL.rindex("    links as")] + "    occ as (select * from base)",
    "orders": """
    occ as (select distinct s_nationkey::int as dataset_id, (l_orderkey // 100) || '/' || l_orderkey as uri from lineitem join supplier on s_suppkey = l_suppkey)""",
    "events": """
    occ as (select distinct (dense_rank() over (order by event_type) - 1)::int as dataset_id, strftime(ts, '%Y-%m-%d') || '/' || user_id as uri from events)""",
    "words": """
    occ as (select distinct dataset_id, uri from (select regexp_extract(source, '([0-9]+)', 1)::int as dataset_id, unnest(regexp_split_to_array(lower(text), '[^a-zà-ÿß]+')) as uri from documents) where uri <> '')""",
    "pages": """
    hrefs as (select regexp_extract(url, '^[a-z]+://([^/:?#]*)', 1) as host, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as uri from pages),
    base as (select distinct (dense_rank() over (order by host) - 1)::int as dataset_id, uri from hrefs),
    links as (select distinct b.dataset_id, l.u, l.v from base b join (
        select * from (select uri as u, lead(uri) over (partition by folded order by uri) as v from (
            select uri, regexp_replace(lower(uri), '[^a-z0-9à-ÿß]', '', 'g') as folded from (select distinct uri from base)) where folded <> '') where v is not null) l on l.u = b.uri),
    occ as (select dataset_id, uri from base union select dataset_id, v from links)""",
}
