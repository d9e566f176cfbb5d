"""Queries over the given tables, one per method, variant, baseline, measure or workload, and their DuckDB twins."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkmesh.functions import masks
from linkmesh.functions.uris import prefix_of
from linkmesh.operators import approx, baselines, costs, definitions, discovery, elements, equivalence, lattice, prefixes
from linkmesh.plans import sql as plans
from linkmesh.sources import fixtures as fx
from linkmesh.staging import Stage
from linkmesh.streaming import maintenance

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

# --- SQL that twins share: closure of links, element index, direct counts, nodes.

CLOSURE = """
    sym as (select u as a, v as b from links union select v, u from links),
    reach as (select a as x, a as y from sym union select r.x, s.b from reach r join sym s on s.a = r.y),
    cat as (select x as uri, min(y) as class_id from reach group by x)"""
NO_CLOSURE = """
    cat as (select '' as uri, '' as class_id where false)"""
INDEX = """
    el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri),
    bits as (select dataset_id, (row_number() over (order by dataset_id) - 1)::int as bit from (select distinct dataset_id from occ)),
    ei as (select element, bit_or(1::bigint << bit)::bigint as mask, count(*)::int as card from el join bits using (dataset_id) group by element having count(*) >= 2),
    dc as (select mask, any_value(card)::int as card, count(*) as cnt from ei group by mask)"""
_BEDS = {"supply": fx.supply, "nations": fx.nations, "regions": fx.regions, "orders": fx.orders, "events": fx.events, "words": fx.words, "pages": fx.pages}


def nodes_sql(level: int) -> str:
    """CTE nodes(mask, level): all sets of 2 to ``level`` datasets."""
    parts = []
    for k in range(2, level + 1):
        names = [f"b{i}" for i in range(k)]
        mask = " | ".join(f"(1::bigint << {n}.bit)" for n in names)
        order = " and ".join(f"{a}.bit < {b}.bit" for a, b in zip(names, names[1:]))
        parts.append(f"select ({mask})::bigint as mask, {k} as level from {', '.join(f'bits {n}' for n in names)} where {order}")
    return "nodes as (" + " union all ".join(parts) + ")"


ALL_NODES = "nodes as (select n::bigint as mask, bit_count(n::bigint)::int as level from generate_series(1, (1 << (select count(*) from bits)::int) - 1) g(n) where bit_count(n::bigint) >= 2)"
COUNTED = "lat as (select n.mask, n.level::int as level, sum(d.cnt)::bigint as common from nodes n join dc d on (d.mask & n.mask) = n.mask group by n.mask, n.level)"


class Bed:
    """A fixture with its catalog, index and direct counts, built when asked for."""

    def __init__(self, spark: SparkSession, sf_dir: str, name: str, linked: bool = True):
        self.spark = spark
        self.fixture = fx.lines(spark, sf_dir, linked) if name == "lines" else _BEDS[name](spark, sf_dir)
        self.stage = Stage(spark, f"bed-{name}")
        self.occ = self.stage.put(self.fixture.occ, "occ")
        self.links = self.fixture.links
        self._catalog = self._bits = self._freq = self._index = self._dc = None

    @property
    def catalog(self) -> DataFrame | None:
        if self._catalog is None and self.links is not None:
            self._catalog = equivalence.build_catalog(self.links)
        return self._catalog

    @property
    def bits(self) -> DataFrame:
        if self._bits is None:
            self._bits = self.stage.put(masks.with_bits(self.occ), "bits")
        return self._bits

    @property
    def ids(self) -> list[int]:
        return [r["dataset_id"] for r in self.bits.orderBy("bit").collect()]

    @property
    def freq(self) -> DataFrame:
        if self._freq is None:
            self._freq = self.stage.put(prefixes.prefix_freq(self.occ), "freq")
        return self._freq

    @property
    def index(self) -> DataFrame:
        if self._index is None:
            self._index = self.stage.put(elements.build_element_index(self.occ, self.catalog, self.freq, bits=self.bits), "index")
        return self._index

    @property
    def dc(self) -> DataFrame:
        if self._dc is None:
            self._dc = self.stage.put(elements.direct_counts(self.index), "dc")
        return self._dc


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def ctes(name: str, *more: str) -> str:
    """The WITH clause of a fixture and of what follows from it."""
    return "with recursive " + ",".join([fx.SQL[name], *more])


# --- Definitions.


@query("common_uris_raw", ctes("regions") + " select uri from occ where dataset_id in (0, 1, 2) group by uri having count(distinct dataset_id) = 3")
def _(spark, sf_dir):
    return definitions.common_uris(fx.regions(spark, sf_dir).occ, [0, 1, 2])


@query("common_uris_semantic", ctes("nations", CLOSURE) + """,
    el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri),
    common as (select element from el where dataset_id in (1, 2, 3) group by element having count(distinct dataset_id) = 3)
    select uri from cat join common on element = class_id union select element from common where element not in (select uri from cat)""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "nations")
    return definitions.common_uris(bed.occ, [1, 2, 3], bed.catalog)


def _joined(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("uri").agg(F.array_join(F.transform(F.sort_array(F.collect_set("dataset_id")), lambda d: d.cast("string")), ",").alias("datasets"))


@query("datasets_of_uri", ctes("regions") + " select uri, string_agg(dataset_id::varchar, ',' order by dataset_id) as datasets from occ group by uri")
def _(spark, sf_dir):
    occ = fx.regions(spark, sf_dir).occ
    return _joined(definitions.datasets_of(occ, occ.select("uri")))


@query("datasets_of_object", ctes("supply", CLOSURE) + """,
    el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri),
    own as (select distinct o.uri, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri)
    select uri, string_agg(dataset_id::varchar, ',' order by dataset_id) as datasets from own join el using (element) group by uri""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    return _joined(definitions.datasets_of(bed.occ, bed.occ.select("uri"), bed.catalog))


@query("equivalence_links", f"with {fx.TRIPLES_SQL} select dataset_id, s as u, o as v from triples where p = '{fx.SAME_AS}'")
def _(spark, sf_dir):
    return equivalence.equivalence_links(fx.triples(spark, sf_dir), fx.SAME_AS)


@query("links_union", ctes("supply") + " select distinct u, v from links")
def _(spark, sf_dir):
    return equivalence.links_of(fx.supply(spark, sf_dir).links)


@query("links_of_set", ctes("supply") + " select distinct u, v from links where dataset_id in (1, 2, 3, 5, 8)")
def _(spark, sf_dir):
    return equivalence.links_of(fx.supply(spark, sf_dir).links, [1, 2, 3, 5, 8])


@query("equivalents_of", ctes("supply", CLOSURE) + " select a.uri, b.uri as equivalent from cat a join cat b using (class_id)")
def _(spark, sf_dir):
    catalog = Bed(spark, sf_dir, "supply").catalog
    return equivalence.equivalents(catalog, catalog)


@query("objects_local", ctes("supply") + """,
    own as (select distinct dataset_id || '|' || u as u, dataset_id || '|' || v as v from links),
    sym as (select u as a, v as b from own union select v, u from own),
    reach as (select a as x, a as y from sym union select r.x, s.b from reach r join sym s on s.a = r.y),
    cat as (select x as uri, min(y) as class_id from reach group by x)
    select o.dataset_id, count(distinct coalesce(c.class_id, o.dataset_id || '|' || o.uri)) as rwo from occ o left join cat c on c.uri = o.dataset_id || '|' || o.uri group by o.dataset_id""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    return definitions.count_objects(bed.occ, bed.links, "local")


@query("objects_global", ctes("supply", CLOSURE) + " select o.dataset_id, count(distinct coalesce(c.class_id, o.uri)) as rwo from occ o left join cat c on c.uri = o.uri group by o.dataset_id")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    return definitions.count_objects(bed.occ, bed.links, "global", bed.catalog)


@query("objects_of_set", ctes("supply") + """,
    own as (select distinct u, v from links where dataset_id in (1, 2, 3, 5, 8)),
    sym as (select u as a, v as b from own union select v, u from own),
    reach as (select a as x, a as y from sym union select r.x, s.b from reach r join sym s on s.a = r.y),
    cat as (select x as uri, min(y) as class_id from reach group by x)
    select count(distinct coalesce(c.class_id, o.uri)) as rwo from occ o left join cat c on c.uri = o.uri where o.dataset_id in (1, 2, 3, 5, 8)""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    return definitions.count_objects(bed.occ, bed.links, [1, 2, 3, 5, 8])


_EL = "el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri)"


@query("inclusions_check", ctes("regions", CLOSURE, _EL) + """,
    raw as (select uri from occ where dataset_id in (0, 1) group by uri having count(distinct dataset_id) = 2),
    classes as (select element from el where dataset_id in (0, 1) group by element having count(distinct dataset_id) = 2),
    meant as (select uri from cat join classes on element = class_id union select element from classes where element not in (select uri from cat)),
    held as (select distinct uri, dataset_id from occ),
    own as (select distinct o.uri, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri),
    reached as (select distinct own.uri, el.dataset_id from own join el using (element))
    select (select count(*) from raw) as common, (select count(*) from meant) as common_by_class, (select count(*) from (select * from raw except select * from meant)) as common_lost,
           (select count(*) from held) as held, (select count(*) from reached) as held_by_class, (select count(*) from (select * from held except select * from reached)) as held_lost""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "regions")
    uris = bed.occ.select("uri").distinct()
    parts = {
        "common": definitions.common_uris(bed.occ, [0, 1]), "common_by_class": definitions.common_uris(bed.occ, [0, 1], bed.catalog).distinct(), "common_lost": definitions.check_inclusions(bed.occ, bed.catalog, [0, 1]),
        "held": definitions.datasets_of(bed.occ, uris), "held_by_class": definitions.datasets_of(bed.occ, uris, bed.catalog).distinct(), "held_lost": definitions.check_dataset_inclusions(bed.occ, bed.catalog),
    }
    return reduce(DataFrame.crossJoin, [df.agg(F.count("*").alias(name)) for name, df in parts.items()])


@query("equivalents_of_set", ctes("supply") + """,
    own as (select distinct u, v from links where dataset_id in (1, 2, 3, 5, 8)),
    sym as (select u as a, v as b from own union select v, u from own),
    reach as (select a as x, a as y from sym union select r.x, s.b from reach r join sym s on s.a = r.y),
    cat as (select x as uri, min(y) as class_id from reach group by x)
    select a.uri, b.uri as equivalent from cat a join cat b using (class_id) where a.uri in (select uri from occ)""")
def _(spark, sf_dir):
    fixture = fx.supply(spark, sf_dir)
    return equivalence.equivalents_in(fixture.links, fixture.occ, [1, 2, 3, 5, 8])


@query("class_numbers_dense", ctes("supply", CLOSURE) + " select uri, class_id, dense_rank() over (order by class_id) - 1 as class_no from cat")
def _(spark, sf_dir):
    return equivalence.with_class_numbers(Bed(spark, sf_dir, "supply").catalog)


@query("class_numbers_hashed", ctes("supply", CLOSURE) + " select count(*) as uris, count(distinct class_id) as classes, count(distinct class_id) as numbers from cat")
def _(spark, sf_dir):
    numbered = equivalence.with_class_numbers(Bed(spark, sf_dir, "supply").catalog, "hash")
    return numbered.agg(F.count("*").alias("uris"), F.count_distinct("class_id").alias("classes"), F.count_distinct("class_no").alias("numbers"))


@query("object_identity", ctes("supply", CLOSURE) + """
    select (select count(distinct coalesce(c.class_id, o.uri)) from occ o left join cat c on c.uri = o.uri) as objects, (select count(distinct uri) from occ) as uris,
           (select count(*) from cat) as linked, (select count(distinct class_id) from cat) as classes, true as holds""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    return definitions.check_object_identity(bed.occ, bed.catalog)


@query("common_literals", f"with {fx.TRIPLES_SQL}, lit as (select distinct dataset_id, o from triples where p = 'name') select a.dataset_id as a, b.dataset_id as b, count(*) as common from lit a join lit b using (o) where a.dataset_id < b.dataset_id group by 1, 2")
def _(spark, sf_dir):
    literals = fx.triples(spark, sf_dir).where("p = 'name'").select("dataset_id", F.col("o").alias("uri"))
    found = discovery.connected_sets(literals.distinct(), None, 2)
    return found.select(F.split("ids", ",")[0].cast("int").alias("a"), F.split("ids", ",")[1].cast("int").alias("b"), "common")


# --- Catalogs.


def _catalog_query(name: str, kind: str, method: str) -> None:
    @query(name, f"with recursive {fx.PART_LINKS_SQL[kind]}, {CLOSURE} select uri, class_id from cat")
    def _(spark, sf_dir):
        return equivalence.build_catalog(fx.part_links(spark, sf_dir, kind), method)


for _method in ("hook", "star", "partition_merge", "label_prop"):
    _catalog_query(f"catalog_{_method}", "AB", _method)
_catalog_query("catalog_dfs", "A", "dfs")
_catalog_query("catalog_signature_chains", "A", "signature")
_catalog_query("catalog_long_chains", "PATH", "hook")


@query("catalog_signature_local", ctes("supply", CLOSURE) + " select uri, class_id from cat")
def _(spark, sf_dir):
    return equivalence.build_catalog(fx.supply(spark, sf_dir).links, "signature")


@query("catalog_recursive_sql", f"with {fx.PART_LINKS_SQL['A']} select uri, first_value(uri) over (partition by p_brand, p_size order by p_partkey) as class_id from part_uris where uri in (select u from links union select v from links)")
def _(spark, sf_dir):
    return equivalence.closure_recursive_sql(spark, fx.part_links(spark, sf_dir, "A"))


@query("catalog_incremental", f"with recursive {fx.PART_LINKS_SQL['AB']}, {CLOSURE} select uri, class_id from cat")
def _(spark, sf_dir):
    first = equivalence.build_catalog(fx.part_links(spark, sf_dir, "A"))
    return equivalence.extend_catalog(first, fx.part_links(spark, sf_dir, "B"))


@query("class_members", f"with recursive {fx.PART_LINKS_SQL['A']}, {CLOSURE} select class_id, count(*) as size, string_agg(uri, ',' order by uri) as members from cat group by class_id")
def _(spark, sf_dir):
    members = equivalence.class_members(equivalence.build_catalog(fx.part_links(spark, sf_dir, "A")))
    return members.withColumn("members", F.array_join("members", ","))


_INFERRED = """,
    asked as (select count(*) as asserted from (select distinct least(u, v), greatest(u, v) from links where u <> v)),
    sizes as (select count(*) as k from cat group by class_id),
    closed as (select coalesce(sum(k * (k - 1) // 2), 0)::bigint as n from sizes)"""


@query("inferred_links", f"with recursive {fx.PART_LINKS_SQL['A']}, {CLOSURE}{_INFERRED} select asserted, n - asserted as inferred, round(100 * (n - asserted) / asserted, 6) as pct from asked, closed")
def _(spark, sf_dir):
    links = fx.part_links(spark, sf_dir, "A")
    return equivalence.inferred_links(equivalence.build_catalog(links), links)


@query("closure_pairs", f"with recursive {fx.PART_LINKS_SQL['A']}, {CLOSURE} select x as uri, y as other from reach where x < y")
def _(spark, sf_dir):
    return equivalence.closure_pairs(equivalence.build_catalog(fx.part_links(spark, sf_dir, "A")))


@query("catalog_stats", ctes("supply", CLOSURE) + _INFERRED + """
    select (select count(*) from (select distinct u, v from links)) as links, (select count(*) from cat) as catalog_uris, (select count(*) from sizes) as classes,
           (select round(sum(k) / count(*), 6) from sizes) as mean_class, (select max(k) from sizes) as largest_class, asserted, n - asserted as inferred, round(100 * (n - asserted) / asserted, 6) as pct from asked, closed""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    return equivalence.catalog_stats(bed.catalog, bed.links)


# --- Prefixes.

_PREFIX = "regexp_extract(uri, '^(.*[/#:])', 1)"
_FREQ = f"freq as (select {_PREFIX} as prefix, dataset_id, count(*) as freq from occ group by 1, 2)"


@query("prefix_frequency", ctes("lines_unlinked", _FREQ) + " select prefix, dataset_id, freq from freq")
def _(spark, sf_dir):
    return prefixes.prefix_freq(fx.lines(spark, sf_dir, False).occ)


def _postings_query(name: str, order: str, by: str) -> None:
    @query(name, ctes("lines_unlinked", _FREQ) + f" select prefix, string_agg(freq || ':' || dataset_id, ',' order by {by}, dataset_id) as postings from freq group by prefix")
    def _(spark, sf_dir):
        index = prefixes.build_prefix_index(fx.lines(spark, sf_dir, False).occ, order)
        told = F.transform("postings", lambda p: F.concat_ws(":", p["freq"].cast("string"), p["dataset_id"].cast("string")))
        return index.select("prefix", F.array_join(told, ",").alias("postings"))


_postings_query("prefix_postings", "asc", "freq")
_postings_query("prefix_postings_descending", "desc", "freq desc")


@query("prefix_frequency_sql", ctes("lines_unlinked", _FREQ) + " select prefix, dataset_id, freq from freq")
def _(spark, sf_dir):
    plans.register(spark, linkmesh_occurrences=fx.lines(spark, sf_dir, False).occ)
    return spark.sql("SELECT prefix_of(uri) AS prefix, dataset_id, count(*) AS freq FROM linkmesh_occurrences GROUP BY 1, 2")


@query("dsets_upper_bound", ctes("lines_unlinked", _FREQ) + f", per as (select uri, {_PREFIX} as prefix, count(*) as actual from occ group by 1, 2), n as (select prefix, count(*) as bound from freq group by prefix) select uri, actual, bound from per join n using (prefix)")
def _(spark, sf_dir):
    occ = fx.lines(spark, sf_dir, False).occ
    per = occ.groupBy("uri").agg(F.count("*").alias("actual"))
    bound = prefixes.dsets_upper_bound(prefixes.build_prefix_index(occ), occ.select("uri").distinct())
    return per.join(bound, "uri").select("uri", "actual", F.col("bound").cast("long").alias("bound"))


@query("candidate_datasets", ctes("pages", "freq as (select uri[:3] as prefix, dataset_id, count(*) as freq from occ group by 1, 2)") + ", u as (select distinct uri from occ) select uri, count(*) as candidates from u join freq on prefix = uri[:3] group by uri")
def _(spark, sf_dir):
    occ = fx.pages(spark, sf_dir).occ
    rule = prefix_of(F.col("uri"), "first")
    return prefixes.candidate_datasets(prefixes.build_prefix_index(occ, prefix=rule), occ.select("uri").distinct(), rule).groupBy("uri").agg(F.count("*").alias("candidates"))


_SAVINGS = f""", per as (select prefix, count(*) as uris, max(n) = 1 as one from (select {_PREFIX} as prefix, uri from occ group by 1, 2) join (select prefix, count(*) as n from freq group by prefix) using (prefix) group by prefix)
    select count(*) as prefixes, count(*) filter (one) as exclusive_prefixes, sum(uris)::bigint as uris, coalesce(sum(uris) filter (one), 0)::bigint as exclusive_uris,
           round(100 * count(*) filter (one) / count(*), 6) as prefix_pct, round(100 * coalesce(sum(uris) filter (one), 0) / sum(uris), 6) as uri_pct from per"""


@query("prefix_savings", ctes("lines_unlinked", _FREQ) + _SAVINGS)
def _(spark, sf_dir):
    return prefixes.prefix_savings(fx.lines(spark, sf_dir, False).occ)


@query("avg_prefixes", ctes("lines_unlinked", _FREQ) + ", n as (select dataset_id, count(*) as n from freq group by 1) select count(*) as datasets, round(sum(n) / count(*), 6) as avg_prefixes from n")
def _(spark, sf_dir):
    return prefixes.avg_prefixes_per_dataset(prefixes.prefix_freq(fx.lines(spark, sf_dir, False).occ))


@query("stop_prefixes", f"with {fx.TRIPLES_SQL}, occ as (select dataset_id, s as uri from triples union select dataset_id, o from triples where o_is_uri) select uri, count(*) as datasets from occ where not starts_with(uri, 'brand:') group by uri")
def _(spark, sf_dir):
    occ = equivalence.occurrences_from_triples(fx.triples(spark, sf_dir))
    return prefixes.exclude_prefixes(occ, ["brand:"], prefix_of(F.col("uri"), "regex", "^([^:]*:)")).groupBy("uri").agg(F.count("*").alias("datasets"))


@query("prune_exclusive", ctes("lines", CLOSURE, _FREQ) + f" select o.dataset_id, o.uri from occ o where o.uri in (select uri from cat) or regexp_extract(o.uri, '^(.*[/#:])', 1) in (select prefix from freq group by prefix having count(*) > 1)")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "lines")
    return prefixes.prune_exclusive(bed.occ, bed.freq, bed.catalog)


@query("resolve_unstored", ctes("lines_unlinked") + " select uri, min(dataset_id) as dataset_id from occ group by uri having count(*) = 1")
def _(spark, sf_dir):
    occ = fx.lines(spark, sf_dir, False).occ
    lone = occ.groupBy("uri").agg(F.count("*").alias("n")).where("n = 1").select("uri")
    return prefixes.resolve_unstored(prefixes.build_prefix_index(occ), occ, lone)


# --- Element index and probes.


def _index_query(name: str, method: str) -> None:
    @query(name, ctes("lines", CLOSURE, INDEX) + " select element, mask, card from ei")
    def _(spark, sf_dir):
        bed = Bed(spark, sf_dir, "lines")
        return elements.build_element_index(bed.occ, bed.catalog, bed.freq, method, bits=bed.bits)


_index_query("element_index_deferred", "deferred")
_index_query("element_index_probe", "probe")


@query("element_index_unpruned", ctes("lines", CLOSURE, INDEX) + " select element, mask, card from ei")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "lines")
    return elements.build_element_index(bed.occ, bed.catalog, None, bits=bed.bits)


@query("element_index_postings", ctes("supply", CLOSURE, "el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri)") + " select element, string_agg(dataset_id::varchar, ',' order by dataset_id) as datasets from el group by element having count(*) >= 2")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    rows = elements.with_elements(bed.occ, bed.catalog)
    index = masks.MaskCodec(1 << 20, "ids").build(rows, "element", "dataset_id").where("card >= 2")
    return index.select("element", F.array_join(F.transform("mask", lambda d: d.cast("string")), ",").alias("datasets"))


@query("element_index_words", ctes("supply", CLOSURE, "el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri), bits as (select dataset_id, (row_number() over (order by dataset_id) - 1)::int as bit from (select distinct dataset_id from occ))") + """
    select element, coalesce(bit_or(case when bit < 63 then 1::bigint << bit end), 0)::bigint as w0, coalesce(bit_or(case when bit >= 63 and bit < 126 then 1::bigint << (bit - 63) end), 0)::bigint as w1, count(*) as card
    from el join bits using (dataset_id) group by element having count(*) >= 2""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    index = elements.build_element_index(bed.occ, bed.catalog, bits=bed.bits)
    return index.select("element", masks.word(index, 0).alias("w0"), masks.word(index, 1).alias("w1"), F.col("card").cast("long").alias("card"))


@query("probe_one_dataset", ctes("lines_unlinked") + ", u as (select distinct uri from occ where dataset_id = 3) select uri, uri in (select uri from occ where dataset_id = 5) as answer from u")
def _(spark, sf_dir):
    occ = fx.lines(spark, sf_dir, False).occ
    return elements.probe(occ, occ.where("dataset_id = 3"), 5)


@query("index_bits", ctes("lines", CLOSURE, INDEX) + """, n as (select count(*) as n from bits), s as (select count(*) as elements, sum(card) as total from ei)
    select n, elements, round(total / elements, 6) as ap, elements * n as bitmap_bits, round(total * log2(n), 6) as posting_bits,
           case when elements * n < round(total * log2(n), 6) then 'bitmap' else 'postings' end as winner from n, s""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "lines")
    return elements.index_bits(bed.index, bed.bits.count())


@query("element_index_stats", ctes("lines", CLOSURE, INDEX) + """, k as (select class_id as element, count(*) as k from cat group by 1)
    select count(*) as objects, sum(coalesce(k, 1))::bigint as uris, count(*) filter (card >= 3) as objects_3, coalesce(sum(coalesce(k, 1)) filter (card >= 3), 0)::bigint as uris_3 from ei left join k using (element)""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "lines")
    return elements.element_index_stats(bed.index, bed.catalog)


@query("element_index_incremental", ctes("lines", CLOSURE, INDEX) + " select element, mask, card from ei")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "lines")
    early, late = bed.occ.where("dataset_id < 10"), bed.occ.where("dataset_id >= 10")
    start = elements.build_element_index(early, bed.catalog, bits=bed.bits, min_datasets=1)
    index, _ = elements.extend_element_index(start, late, bed.catalog, bed.bits)
    return index


_ORDERS = {"ascending": ("asc", "freq, dataset_id"), "descending": ("desc", "freq desc, dataset_id"), "by_id": (list(range(64)), "dataset_id")}


@query("probes_sent", ctes("lines_unlinked", _FREQ) + f""" select sum(case when n = 1 then t when first = top then 2 * t + 1 else t + 1 end)::bigint as probes, count(*) as uris,
    round(count(*) / sum(case when n = 1 then t when first = top then 2 * t + 1 else t + 1 end), 6) as uris_per_probe from (
    select o.uri, count(*) as n, max(place) as top, max(length) - 1 - max(place) as t, arg_min(place, o.dataset_id) as first from occ o
    join (select *, row_number() over (partition by prefix order by freq, dataset_id) - 1 as place, count(*) over (partition by prefix) as length from freq) r on r.prefix = {_PREFIX.replace('uri', 'o.uri')} and r.dataset_id = o.dataset_id
    where length > 1 group by o.uri)""")
def _(spark, sf_dir):
    """Probes by a walk down the posting lists, each answered by the dataset that it is sent to."""
    occ = fx.lines(spark, sf_dir, False).occ
    return elements.walk_probes(occ, Stage(spark, "probes").put(prefixes.prefix_freq(occ), "freq"))[1]


@query("element_index_walk", ctes("lines_unlinked", NO_CLOSURE, INDEX, _FREQ) + f" select element as uri from ei join freq f on f.prefix = {_PREFIX.replace('uri', 'element')} group by element")
def _(spark, sf_dir):
    """URIs that the walk finds in a second dataset: the index without links."""
    occ = fx.lines(spark, sf_dir, False).occ
    return elements.walk_probes(occ, Stage(spark, "probes").put(prefixes.prefix_freq(occ), "freq"))[0]


@query("worst_case_probes", ctes("lines_unlinked", _FREQ) + " " + " union all ".join(f"select '{name}' as posting_order, sum(freq * (length - 1 - place))::bigint as probes from (select *, row_number() over (partition by prefix order by {by}) - 1 as place, count(*) over (partition by prefix) as length from freq)" for name, (_, by) in _ORDERS.items()))
def _(spark, sf_dir):
    freq = Stage(spark, "probes").put(prefixes.prefix_freq(fx.lines(spark, sf_dir, False).occ), "freq")
    rows = [elements.worst_case_probes(freq, order).select(F.lit(name).alias("posting_order"), "probes") for name, (order, _) in _ORDERS.items()]
    return reduce(DataFrame.unionAll, rows)


@query("actual_probes", ctes("lines_unlinked", _FREQ) + " " + " union all ".join(f"""select '{name}' as posting_order, sum(case when n = 1 then t when first = top then 2 * t + 1 else t + 1 end)::bigint as probes from (
    select o.uri, count(*) as n, max(place) as top, max(length) - 1 - max(place) as t, arg_min(place, o.dataset_id) as first from occ o
    join (select *, row_number() over (partition by prefix order by {by}) - 1 as place, count(*) over (partition by prefix) as length from freq) r on r.prefix = {_PREFIX.replace('uri', 'o.uri')} and r.dataset_id = o.dataset_id
    where length > 1 group by o.uri)""" for name, (_, by) in _ORDERS.items()))
def _(spark, sf_dir):
    occ = fx.lines(spark, sf_dir, False).occ
    freq = Stage(spark, "probes").put(prefixes.prefix_freq(occ), "freq")
    rows = [elements.probe_count(occ, freq, None, order).select(F.lit(name).alias("posting_order"), "probes") for name, (order, _) in _ORDERS.items()]
    return reduce(DataFrame.unionAll, rows)


# --- Direct counts and lattices.


def _dc_query(name: str, bed: str, closure: str) -> None:
    @query(name, ctes(bed, closure, INDEX) + " select mask, card, cnt from dc")
    def _(spark, sf_dir):
        return Bed(spark, sf_dir, bed).dc


_dc_query("direct_counts_lines", "lines", CLOSURE)
_dc_query("direct_counts_events", "events", NO_CLOSURE)
_dc_query("direct_counts_pages", "pages", CLOSURE)
_FULL = {"events": ctes("events", NO_CLOSURE, INDEX, ALL_NODES, COUNTED), "regions": ctes("regions", CLOSURE, INDEX, ALL_NODES, COUNTED)}


def _lattice_query(name: str, bed: str, build: Callable[[Bed], DataFrame]) -> None:
    @query(name, _FULL[bed] + " select mask, level, common from lat")
    def _(spark, sf_dir):
        return build(Bed(spark, sf_dir, bed))


_lattice_query("lattice_explode", "events", lambda b: lattice.explode_subsets(b.dc))
_lattice_query("lattice_top_down", "events", lambda b: lattice.top_down(b.dc))
_lattice_query("lattice_bottom_up", "events", lambda b: lattice.bottom_up(b.dc))
_lattice_query("lattice_sweep", "events", lambda b: lattice.bit_sweep(b.dc, 5))
_lattice_query("lattice_level_wise", "events", lambda b: lattice.level_wise(b.dc))
_lattice_query("lattice_scan", "events", lambda b: lattice.by_scan(b.dc, lattice.all_nodes(b.spark, 5)))
_lattice_query("lattice_index_scan", "events", lambda b: lattice.by_index_scan(b.index, lattice.all_nodes(b.spark, 5)))
_lattice_query("lattice_full_regions", "regions", lambda b: lattice.bottom_up(b.dc))
_lattice_query("lattice_table_function", "regions", lambda b: plans.lattice_by_table_function(b.spark, b.dc).select("mask", F.bit_count("mask").alias("level"), "common"))
_lattice_query("straightforward_intersections", "regions", lambda b: baselines.intersections_straightforward(elements.with_elements(b.occ, b.catalog), b.bits))
_lattice_query("semi_join_intersections", "regions", lambda b: baselines.intersections_by_semi_joins(elements.with_elements(b.occ, b.catalog), b.bits, [m for m in range(1, 32) if m.bit_count() >= 2]))


@query("lattice_up_sets", _FULL["regions"] + " select n.mask, string_agg(d.mask::varchar, ',' order by d.mask) as up from lat n join dc d on (d.mask & n.mask) = n.mask group by n.mask")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "regions")
    found = lattice.up_sets(bed.dc, lattice.bottom_up(bed.dc))
    return found.select("mask", F.array_join(F.transform("up", lambda m: m.cast("string")), ",").alias("up"))


def _levels(name: str, bed: str, closure: str, level: int, condition: str, build: Callable[[Bed], DataFrame]) -> None:
    @query(name, ctes(bed, closure, INDEX, nodes_sql(level), COUNTED) + f" select mask, level, common from lat where {condition}")
    def _(spark, sf_dir):
        return build(Bed(spark, sf_dir, bed))


_levels("lattice_pairs", "lines", CLOSURE, 2, "level = 2", lambda b: lattice.explode_subsets(b.dc, 2, 2))
_levels("lattice_triads", "lines", CLOSURE, 3, "level = 3", lambda b: lattice.explode_subsets(b.dc, 3, 3))
_levels("lattice_pairs_words", "words", NO_CLOSURE, 2, "level = 2", lambda b: lattice.explode_subsets(b.dc, 2, 2))
_levels("lattice_threshold", "orders", NO_CLOSURE, 4, "level <= 2 or common >= 40", lambda b: lattice.bottom_up(b.dc, min_common=40, full_levels=2, max_level=4, n=25))
_levels("lattice_threshold_levels", "orders", NO_CLOSURE, 3, "common >= 60", lambda b: lattice.level_wise(b.dc, min_common=60, max_level=3))
_levels("lattice_containing", "nations", CLOSURE, 4, "(mask & 5) = 5", lambda b: lattice.containing(b.dc, 5).transform(lambda d: lattice.explode_subsets(d, 2, 4)).where("(mask & 5) = 5"))


@query("lattice_policy", ctes("words", NO_CLOSURE, INDEX, "nodes as (select n::bigint as mask, bit_count(n::bigint)::int as level from generate_series(1, 16383) g(n) where bit_count(n::bigint) >= 2)", COUNTED) + " select mask, level, common from lat where level <= 5 or common >= 30")
def _(spark, sf_dir):
    """Levels 2 to 5 whole, from 6 on by threshold, up to the highest level; 14 datasets."""
    dc = lattice.restrict_to(Bed(spark, sf_dir, "words").dc, (1 << 14) - 1)
    return lattice.bottom_up(dc, min_common=30, full_levels=5, n=14)


@query("lattice_subset", ctes("nations", CLOSURE, INDEX, "nodes as (select n::bigint as mask, bit_count(n::bigint)::int as level from generate_series(1, 255) g(n) where bit_count(n::bigint) >= 2)", COUNTED) + " select mask, level, common from lat")
def _(spark, sf_dir):
    return lattice.explode_subsets(lattice.restrict_to(Bed(spark, sf_dir, "nations").dc, 255))


@query("single_node", ctes("nations", CLOSURE, INDEX) + " select coalesce(sum(cnt), 0)::bigint as common from dc where (mask & 11) = 11")
def _(spark, sf_dir):
    return lattice.common_count(Bed(spark, sf_dir, "nations").dc, 11)


@query("lattice_edges", _FULL["regions"] + " select a.mask as src, b.mask as dst, log2(b.mask - a.mask)::int as added from lat a join lat b on (a.mask & b.mask) = a.mask and b.level = a.level + 1")
def _(spark, sf_dir):
    return lattice.lattice_edges(lattice.bottom_up(Bed(spark, sf_dir, "regions").dc))


@query("navigate_up", _FULL["regions"] + " select mask, level, common from lat where (mask & 3) = 3 and level = 3")
def _(spark, sf_dir):
    return lattice.navigate(lattice.bottom_up(Bed(spark, sf_dir, "regions").dc), 3, "up")


@query("max_connected_level", ctes("lines", CLOSURE, INDEX) + " select max(card) as level from dc")
def _(spark, sf_dir):
    return lattice.max_connected_level(Bed(spark, sf_dir, "lines").dc)


# --- Rankings, gains and other questions.


def _threshold_query(name: str, level: int, thresholds: list[int], bed: str = "lines", closure: str = CLOSURE) -> None:
    steps = " union all ".join(f"select {t} as threshold" for t in thresholds)
    @query(name, ctes(bed, closure, INDEX, nodes_sql(level), COUNTED) + f" select t.threshold::bigint as threshold, count(*) filter (common >= t.threshold) as sets from lat, ({steps}) t where level = {level} group by 1")
    def _(spark, sf_dir):
        return discovery.sets_per_threshold(lattice.explode_subsets(Bed(spark, sf_dir, bed).dc, level, level), thresholds)


_threshold_query("pairs_per_threshold", 2, [1, 2, 5, 10, 20, 50])
_threshold_query("triads_per_threshold", 3, [1, 2, 5, 10, 20])
_threshold_query("pairs_per_threshold_orders", 2, [1, 20, 50, 100, 200], "orders", NO_CLOSURE)
_threshold_query("triads_per_threshold_orders", 3, [1, 20, 50, 100, 200], "orders", NO_CLOSURE)


@query("top_subsets", ctes("lines", CLOSURE, INDEX, nodes_sql(4), COUNTED) + " select mask, level, common from lat where level >= 3 order by common desc, mask limit 10")
def _(spark, sf_dir):
    return discovery.top_subsets(lattice.explode_subsets(Bed(spark, sf_dir, "lines").dc, 3, 4))


@query("top_subsets_without_hubs", ctes("lines", CLOSURE, INDEX, nodes_sql(3), COUNTED) + " select mask, level, common from lat where level >= 3 and (mask & 1) = 0 order by common desc, mask limit 5")
def _(spark, sf_dir):
    return discovery.top_subsets(lattice.explode_subsets(Bed(spark, sf_dir, "lines").dc, 3, 3), n=5, exclude=1)


def _domain_masks(bed: Bed, sf_dir: str) -> dict[str, int]:
    nation = fx.read(bed.spark, sf_dir, "nation").select(F.col("n_nationkey").alias("dataset_id"), "n_regionkey")
    rows = bed.bits.join(nation, "dataset_id").collect()
    out: dict[str, int] = {}
    for r in rows:
        out[f"r{r['n_regionkey']}"] = out.get(f"r{r['n_regionkey']}", 0) | 1 << r["bit"]
    return out


@query("max_subset_per_level", ctes("nations", CLOSURE, INDEX, nodes_sql(3), COUNTED) + """,
    dom as (select 'r' || n_regionkey as domain, bit_or(1::bigint << bit)::bigint as dmask from bits join nation on n_nationkey = dataset_id group by 1),
    tagged as (select domain, level, mask, common from lat join dom on (dmask & mask) = mask union all select 'mix', level, mask, common from lat)
    select domain, level, mask, common from tagged qualify row_number() over (partition by domain, level order by common desc, mask) = 1""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "nations")
    return discovery.max_subset_per_level(lattice.explode_subsets(bed.dc, 2, 3), _domain_masks(bed, sf_dir))


_FREQUENT = """, el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri),
    many as (select element from el group by element having count(*) >= 3), rwo as (select dataset_id, count(*) as rwo from el group by 1),
    frequent as (select dataset_id, count(*) as objects from el join many using (element) group by 1)"""


def _frequent(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    rows = elements.with_elements(bed.occ, bed.catalog)
    index = masks.MaskCodec(1 << 20, "ids").build(rows, "element", "dataset_id")
    return discovery.frequent_objects_by_dataset(index, definitions.count_objects(bed.occ, bed.links, "global", bed.catalog))


@query("frequent_objects_by_dataset", ctes("supply", CLOSURE) + _FREQUENT + " select dataset_id, objects, round(100 * objects / rwo, 6) as pct from frequent join rwo using (dataset_id) order by objects desc, dataset_id limit 10")
def _(spark, sf_dir):
    return _frequent(spark, sf_dir).orderBy(F.desc("objects"), "dataset_id").limit(10)


@query("datasets_with_at_least", ctes("supply", CLOSURE) + _FREQUENT + " select t.least::bigint as least, count(*) filter (objects >= t.least) as datasets from frequent, (select 1 as least union all select 2 union all select 5) t group by 1")
def _(spark, sf_dir):
    return discovery.datasets_with_at_least(_frequent(spark, sf_dir), [1, 2, 5])


_SETS = {
    2: "select distinct a.dataset_id as a, b.dataset_id as b from {t} a join {t} b using (element) where a.dataset_id < b.dataset_id",
    3: "select distinct a.dataset_id as a, b.dataset_id as b, c.dataset_id as c from {t} a join {t} b using (element) join {t} c using (element) where a.dataset_id < b.dataset_id and b.dataset_id < c.dataset_id",
}


def _gain_query(name: str, level: int, asserted: bool) -> None:
    before = "select dataset_id, uri as element from occ"
    if asserted:
        before += " union select o.dataset_id, l.u || '|' || l.v from occ o join (select distinct u, v from links) l on o.uri = l.u or o.uri = l.v"
    @query(name, ctes("supply", CLOSURE) + f""", el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri), raw as ({before}),
        x as (select count(*) as connected from ({_SETS[level].format(t='el')})), y as (select count(*) as without from ({_SETS[level].format(t='raw')}))
        select connected, without, connected - without as gained, round(100 * (connected - without) / connected, 6) as pct from x, y""")
    def _(spark, sf_dir):
        bed = Bed(spark, sf_dir, "supply")
        return discovery.closure_gain(bed.occ, bed.catalog, level, bed.links if asserted else None)


_gain_query("closure_gain_pairs", 2, False)
_gain_query("closure_gain_triads", 3, False)
_gain_query("closure_gain_pairs_one_hop", 2, True)
_gain_query("closure_gain_triads_one_hop", 3, True)


@query("most_connected", ctes("lines", CLOSURE, INDEX) + " select b.dataset_id, sum(cnt)::bigint as common from dc join bits b on (mask >> b.bit) & 1 = 1 where mask & 1 = 1 and b.bit <> 0 group by 1 order by common desc, b.dataset_id limit 5")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "lines")
    return discovery.most_connected(bed.dc, 0, 5, bed.ids)


@query("pluralism", ctes("lines", CLOSURE, INDEX) + " select sum(cnt)::bigint as objects, round(sum(bit_count(mask & 127) * cnt) / sum(cnt), 6) as mean_sources from dc where mask & 1 = 1")
def _(spark, sf_dir):
    return discovery.pluralism(Bed(spark, sf_dir, "lines").dc, 0, 126)


def _greedy_sql(mode: str, k: int) -> list[str]:
    """CTEs of k greedy choices for the dataset of bit 0: ``<mode><i>`` holds the bits chosen so far."""
    held = "(mask >> b.bit) & 1"
    after = f"1 + bit_count(mask & chosen) + ({held})"
    gain = f"sum(cnt * ({held}))" if mode == "mean" else f"sum(case when {after} >= 3 then cnt else 0 end) * 1048576 + sum(cnt * least({after}, 3))"
    parts = [f"{mode}0 as (select 0::bigint as chosen, -1 as bit)"]
    for i in range(1, k + 1):
        parts.append(f"""{mode}{i} as (select chosen | (1::bigint << bit) as chosen, bit from (
            select b.bit, chosen, {gain} as gain from dc, bits b, {mode}{i - 1} c where mask & 1 = 1 and b.bit <> 0 and (chosen >> b.bit) & 1 = 0 group by b.bit, chosen) order by gain desc, bit limit 1)""")
    return parts


@query("pluralism_greedy", ctes("lines", CLOSURE, INDEX, *_greedy_sql("mean", 5), *_greedy_sql("coverage", 5)) + " " + " union all ".join(f"select '{mode}' as mode, {i - 1}::int as place, dataset_id::int as dataset_id from {mode}{i} c join bits b on b.bit = c.bit" for mode in ("mean", "coverage") for i in range(1, 6)))
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "lines")
    rows = [(mode, i, bed.ids[p]) for mode in ("mean", "coverage") for i, p in enumerate(discovery.maximize_pluralism(bed.dc, 0, 5, mode))]
    return spark.createDataFrame(rows, "mode string, place int, dataset_id int")


_LINKED_TRIPLES = ",".join([fx.TRIPLES_SQL, """
    sym as (select s as a, o as b from triples where p = 'sameObject' union select o, s from triples where p = 'sameObject'),
    start as (select min(s) as uri from triples where p = 'sameObject'),
    near as (select uri from start union select b from near join sym on a = uri)"""])


@query("lookup_entity", f"with recursive {_LINKED_TRIPLES} select dataset_id, s, p, o, o_is_uri from triples where s in (select uri from near) or (o_is_uri and o in (select uri from near))")
def _(spark, sf_dir):
    triples = Stage(spark, "lookup").put(fx.triples(spark, sf_dir), "triples")
    links = equivalence.equivalence_links(triples, fx.SAME_AS)
    return discovery.lookup_entity(links.agg(F.min("u")).first()[0], triples, equivalence.build_catalog(links))


_BRIDGES = """, el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri),
    shared as (select x.dataset_id as a, y.dataset_id as b, count(*) as common from el x join el y using (element) where x.dataset_id < y.dataset_id group by 1, 2),
    stated as (select a, b, count(*) as links from (select distinct least(x.dataset_id, y.dataset_id) as a, greatest(x.dataset_id, y.dataset_id) as b, u, v from (select distinct u, v from links) join occ x on x.uri = u join occ y on y.uri = v where x.dataset_id <> y.dataset_id) group by 1, 2)"""


@query("pair_bridges", ctes("supply", CLOSURE) + _BRIDGES + " select a, b, links from stated")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    return discovery.pair_bridges(bed.occ, bed.links)


@query("bridge_graph", ctes("supply", CLOSURE) + _BRIDGES + " select a, b, coalesce(links, 0) as links, coalesce(common, 0) as common from shared full join stated using (a, b)")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    return discovery.bridge_graph(bed.occ, bed.links, bed.catalog)


@query("dataset_stats", f"with {fx.TRIPLES_SQL}, dom as (select n_nationkey as dataset_id, r_name as domain from nation join region on n_regionkey = r_regionkey), t as (select dataset_id, count(*) as triples from triples group by 1), occ as (select dataset_id, s as uri from triples union select dataset_id, o from triples where o_is_uri), u as (select dataset_id, count(*) as uris from occ group by 1) select coalesce(domain, 'total') as domain, count(*) as datasets, sum(triples)::bigint as triples, sum(uris)::bigint as uris from t join u using (dataset_id) join dom using (dataset_id) group by rollup (domain)")
def _(spark, sf_dir):
    triples = Stage(spark, "stats").put(fx.triples(spark, sf_dir), "triples")
    nation, region = fx.read(spark, sf_dir, "nation"), fx.read(spark, sf_dir, "region")
    domain = nation.join(region, nation.n_regionkey == region.r_regionkey).select(F.col("n_nationkey").alias("dataset_id"), F.col("r_name").alias("domain"))
    counts = triples.groupBy("dataset_id").agg(F.count("*").alias("triples"))
    uris = equivalence.occurrences_from_triples(triples).groupBy("dataset_id").agg(F.count("*").alias("uris"))
    per = counts.join(uris, "dataset_id").join(F.broadcast(domain), "dataset_id")
    return per.rollup("domain").agg(F.count("*").alias("datasets"), F.sum("triples").alias("triples"), F.sum("uris").alias("uris")).withColumn("domain", F.coalesce("domain", F.lit("total")))


@query("snapshot_diff", ctes("events", NO_CLOSURE, INDEX.replace("from occ o left", "from (select * from occ where uri < '2024-01-16') o left").replace("distinct dataset_id from occ", "distinct dataset_id from occ")) + """,
    nodes as (select n::bigint as mask, bit_count(n::bigint)::int as level from generate_series(1, 31) g(n) where bit_count(n::bigint) >= 2),
    lat as (select n.mask, sum(d.cnt)::bigint as common from nodes n join dc d on (d.mask & n.mask) = n.mask group by n.mask),
    el2 as (select distinct dataset_id, uri as element from occ), ei2 as (select element, bit_or(1::bigint << bit)::bigint as mask from el2 join bits using (dataset_id) group by element having count(*) >= 2),
    lat2 as (select n.mask, count(*) as common from nodes n join ei2 d on (d.mask & n.mask) = n.mask group by n.mask)
    select mask, coalesce(a.common, 0) as before, coalesce(b.common, 0) as after, coalesce(b.common, 0) - coalesce(a.common, 0) as delta from lat a full join lat2 b using (mask) where coalesce(a.common, 0) <> coalesce(b.common, 0)""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "events")
    early = elements.build_element_index(bed.occ.where("uri < '2024-01-16'"), bits=bed.bits)
    return discovery.lattice_diff(lattice.explode_subsets(elements.direct_counts(early)), lattice.explode_subsets(bed.dc))


@query("published_statements", _FULL["regions"] + """ select '<urn:linkmesh:set/' || mask || '> <urn:linkmesh:commonObjects> "' || common || '"^^<http://www.w3.org/2001/XMLSchema#integer> .' as value from lat
    union all select '<urn:linkmesh:set/' || mask || '> <urn:linkmesh:member> <urn:linkmesh:dataset/' || b.dataset_id || '> .' from lat join bits b on (mask >> b.bit) & 1 = 1""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "regions")
    return discovery.as_statements(lattice.bottom_up(bed.dc), bed.ids)


# --- Costs.


@query("check_cost", ctes("lines", CLOSURE, INDEX) + " select count(*) as masks, sum(pow(2.0, card))::double as check_cost from dc")
def _(spark, sf_dir):
    return costs.check_cost(Bed(spark, sf_dir, "lines").dc)


@query("edge_counts", "select n::int as n, (n * pow(2, n - 1))::bigint as top_down, pow(2, n)::bigint as bottom_up, ((n - 2) * pow(2, n - 1))::bigint as extra from generate_series(2, 25) g(n)")
def _(spark, sf_dir):
    return spark.createDataFrame([(n, *costs.edge_counts(n).values()) for n in range(2, 26)], "n int, top_down long, bottom_up long, extra long")


@query("cost_tradeoff", "with m as (select unnest([1.0, 1.2, 1.4, 1.6, 1.8, 2.0])::double as m), n as (select n::int as n from generate_series(3, 25) g(n)) select m, n, n * n * (case when m = 1 then n - 1 else (pow(m, n - 1) - 1) / (m - 1) end) < (n - 2) * pow(2.0, n - 1) as bottom_up_wins from m, n")
def _(spark, sf_dir):
    rows = [(m, n, costs.bottom_up_wins(n, m)) for m in (1.0, 1.2, 1.4, 1.6, 1.8, 2.0) for n in range(3, 26)]
    return spark.createDataFrame(rows, "m double, n int, bottom_up_wins boolean")


@query("mask_law", ctes("orders", NO_CLOSURE, INDEX) + ", sizes as (select card - 2.0 as x, ln(n) as y from (select card, count(*) as n from dc group by card)) select round(2 * exp(regr_slope(y, x)), 6) as m, round(exp(regr_intercept(y, x)), 6) as k, count(*) as sizes from sizes")
def _(spark, sf_dir):
    return costs.fit_mask_law(Bed(spark, sf_dir, "orders").dc)


@query("up_sizes_check", _FULL["regions"] + ", e as (select sum(pow(2, card) - 1 - card)::bigint as expected from dc), a as (select count(*) as actual from lat n join dc d on (d.mask & n.mask) = n.mask) select expected, actual from e, a")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "regions")
    return costs.check_up_sizes(bed.dc, lattice.bottom_up(bed.dc))


@query("index_stats_lines", ctes("lines", CLOSURE, INDEX, _FREQ) + " select (select count(distinct prefix) from freq) as prefixes, (select count(distinct element) from el) as objects, (select count(*) from ei) as indexed, (select count(*) from ei where card >= 3) as in_three, (select count(*) from dc) as masks")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "lines")
    out = bed.freq.agg(F.count_distinct("prefix").alias("prefixes")).crossJoin(elements.with_elements(bed.occ, bed.catalog).agg(F.count_distinct("element").alias("objects")))
    return out.crossJoin(bed.index.agg(F.count("*").alias("indexed"), F.count_if(F.col("card") >= 3).alias("in_three"))).crossJoin(bed.dc.agg(F.count("*").alias("masks")))


@query("approx_common", ctes("words") + ", x as (select count(*) as exact from (select uri from occ where dataset_id in (0, 1) group by uri having count(distinct dataset_id) = 2)) select unnest(['theta', 'sampling', 'inclusion_exclusion']) as method, exact, true as within_bound from x")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "words")
    exact = definitions.common_uris(bed.occ, [0, 1]).agg(F.count("*").alias("exact"))
    ways = {"theta": approx.by_theta(bed.occ, None, [0, 1]), "sampling": approx.by_sampling(bed.occ, None, [0, 1]), "inclusion_exclusion": approx.by_inclusion_exclusion(bed.occ, None, 0, 1)}
    a, b, union = (bed.occ.where(F.col("dataset_id").isin(some)).select("uri").distinct().count() for some in ([0], [1], [0, 1]))
    rows = []
    for way, df in ways.items():
        near = F.abs(F.col("estimate") - F.col("exact")) <= approx.error_bound(way, a, b, a + b - union, union)
        rows.append(df.select(F.col("estimate").cast("double").alias("estimate")).crossJoin(exact).select(F.lit(way).alias("method"), "exact", near.alias("within_bound")))
    return reduce(DataFrame.unionAll, rows)


# --- Streams.


@query("stream_direct_counts", ctes("events", NO_CLOSURE, INDEX) + " select mask, card, cnt from dc")
def _(spark, sf_dir):
    """Direct counts kept by a stateful stream over the events in several files, after all have arrived."""
    stage = Stage(spark, "stream")
    bed = Bed(spark, sf_dir, "events")
    rows = bed.occ.join(F.broadcast(bed.bits), "dataset_id").select(F.col("uri").alias("element"), F.col("bit").cast("int").alias("bit"))
    source = f"{stage.root}/source"
    rows.repartition(4).write.mode("overwrite").parquet(source)
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 2).parquet(source)
    target = f"{stage.root}/changes"
    run = maintenance.mask_changes(stream).writeStream.format("parquet").option("path", target).option("checkpointLocation", f"{stage.root}/log").outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    return maintenance.direct_counts_of(spark.read.schema("mask long, delta long").parquet(target))


# --- Surrounding operators, on the base tables.


@query("op_rollup_levels", "select coalesce(n_regionkey, -1)::int as region, coalesce(s_nationkey, -1)::int as nation, count(*) as suppliers from supplier join nation on n_nationkey = s_nationkey group by rollup (n_regionkey, s_nationkey)")
def _(spark, sf_dir):
    supplier, nation = fx.read(spark, sf_dir, "supplier"), fx.read(spark, sf_dir, "nation")
    joined = supplier.join(F.broadcast(nation), supplier.s_nationkey == nation.n_nationkey)
    return joined.rollup("n_regionkey", "s_nationkey").agg(F.count("*").alias("suppliers")).select(F.coalesce("n_regionkey", F.lit(-1)).alias("region"), F.coalesce("s_nationkey", F.lit(-1)).alias("nation"), "suppliers")


@query("op_cube_domain_level", ctes("nations", CLOSURE, INDEX) + ", d as (select 'r' || n_regionkey as domain, card, cnt from dc join bits on (mask >> bit) & 1 = 1 join nation on n_nationkey = dataset_id) select coalesce(domain, 'all') as domain, coalesce(card, 0)::int as card, sum(cnt)::bigint as objects from d group by cube (domain, card)")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "nations")
    nation = fx.read(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("dataset_id"), F.concat(F.lit("r"), F.col("n_regionkey").cast("string")).alias("domain"))
    rows = bed.dc.select("card", "cnt", F.explode(masks.positions(F.col("mask"))).alias("bit")).join(bed.bits, "bit").join(nation, "dataset_id")
    return rows.cube("domain", "card").agg(F.sum("cnt").alias("objects")).select(F.coalesce("domain", F.lit("all")).alias("domain"), F.coalesce("card", F.lit(0)).alias("card"), "objects")


@query("op_pivot_levels", "select l_returnflag, count(*) filter (l_linestatus = 'F') as f, count(*) filter (l_linestatus = 'O') as o from lineitem group by 1")
def _(spark, sf_dir):
    out = fx.read(spark, sf_dir, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count("l_orderkey"))
    return out.select("l_returnflag", F.coalesce("F", F.lit(0)).cast("long").alias("f"), F.coalesce("O", F.lit(0)).cast("long").alias("o"))


@query("op_asof_snapshot", "with s as (select user_id, ts, value from events where event_type = (select min(event_type) from events)), c as (select event_id, user_id, ts from events where event_type = (select max(event_type) from events)) select c.event_id, arg_max(s.value, s.ts) as latest from c join s on s.user_id = c.user_id and s.ts <= c.ts group by c.event_id")
def _(spark, sf_dir):
    """The latest value of the first event type at each event of the last one: a window, not a join of all pairs."""
    rows = fx.read(spark, sf_dir, "events").where("event_type is not null")
    ends = rows.agg(F.min("event_type").alias("lo"), F.max("event_type").alias("hi"))
    rows = rows.crossJoin(F.broadcast(ends)).where("event_type = lo or event_type = hi")
    run = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    latest = F.max_by(F.when(F.col("event_type") == F.col("lo"), F.col("value")), F.when(F.col("event_type") == F.col("lo"), F.col("ts"))).over(run)
    return rows.withColumn("latest", latest).where("event_type = hi and latest is not null").select("event_id", "latest")


@query("op_interval_cooccurrence", "select least(a.event_type, b.event_type) as x, greatest(a.event_type, b.event_type) as y, count(*) as pairs from events a join events b on a.user_id = b.user_id and a.event_type < b.event_type and abs(epoch(a.ts) - epoch(b.ts)) <= 3600 group by 1, 2")
def _(spark, sf_dir):
    """Pairs of events of a user within an hour, by hourly buckets and an equi join on neighbours."""
    rows = fx.read(spark, sf_dir, "events").select("user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    a = rows.withColumn("s", F.unix_micros("ts")).withColumn("h", F.floor(F.col("s") / 3_600_000_000))
    b = a.select(F.col("user_id").alias("u2"), F.col("event_type").alias("t2"), F.col("s").alias("s2"), F.explode(F.array(F.col("h") - 1, F.col("h"), F.col("h") + 1)).alias("h2"))
    near = a.join(b, (F.col("user_id") == F.col("u2")) & (F.col("h") == F.col("h2")) & (F.col("event_type") < F.col("t2")) & (F.abs(F.col("s") - F.col("s2")) <= 3_600_000_000))
    return near.groupBy(F.col("event_type").alias("x"), F.col("t2").alias("y")).agg(F.count("*").alias("pairs"))


@query("op_window_shares", ctes("lines_unlinked", _FREQ) + ", per as (select prefix, sum(freq)::bigint as uris from freq group by 1), r as (select uris, row_number() over (order by uris desc, prefix) as place, sum(uris) over (order by uris desc, prefix rows unbounded preceding)::bigint as running, ntile(10) over (order by uris desc, prefix) as decile from per) select place::int as place, uris, running, decile::int as decile from r where place <= 100")
def _(spark, sf_dir):
    per = prefixes.prefix_freq(fx.lines(spark, sf_dir, False).occ).groupBy("prefix").agg(F.sum("freq").alias("uris"))
    order = Window.orderBy(F.desc("uris"), "prefix")
    out = per.select("uris", F.row_number().over(order).alias("place"), F.sum("uris").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.ntile(10).over(order).alias("decile"))
    return out.where("place <= 100").select("place", "uris", "running", "decile")


@query("op_setops_uris", ctes("regions") + " select 'all' as kind, count(*) as n from (select uri from occ where dataset_id = 0 intersect select uri from occ where dataset_id = 1) union all select 'except', count(*) from (select uri from occ where dataset_id = 0 except select uri from occ where dataset_id = 1) union all select 'union', count(*) from (select uri from occ where dataset_id = 0 union select uri from occ where dataset_id = 1)")
def _(spark, sf_dir):
    occ = fx.regions(spark, sf_dir).occ
    a, b = (occ.where(F.col("dataset_id") == d).select("uri") for d in (0, 1))
    rows = [df.agg(F.count("*").alias("n")).select(F.lit(k).alias("kind"), "n") for k, df in (("all", a.intersect(b)), ("except", a.subtract(b)), ("union", a.union(b).distinct()))]
    return reduce(DataFrame.unionAll, rows)


@query("op_json_props", "select event_type, json_extract_string(props, '$.k') as k, count(*) as n from events group by 1, 2")
def _(spark, sf_dir):
    return fx.read(spark, sf_dir, "events").groupBy("event_type", F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n"))


@query("op_hosts", "select regexp_extract(url, '^[a-z]+://([^/:?#]*)', 1) as host, count(*) as pages from pages group by 1")
def _(spark, sf_dir):
    return fx.read(spark, sf_dir, "pages").groupBy(prefix_of(F.col("url"), "host").alias("host")).agg(F.count("*").alias("pages"))


@query("op_days", "select strftime(ts, '%Y-%m-%d') as day, count(*) as events, count(distinct user_id) as users from events group by 1")
def _(spark, sf_dir):
    return fx.read(spark, sf_dir, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("events"), F.count_distinct("user_id").alias("users"))


@query("op_mask_text", ctes("events", NO_CLOSURE, INDEX) + " select mask, reverse(right('00000' || bin(mask), 5)) as digits, cnt from dc")
def _(spark, sf_dir):
    return Bed(spark, sf_dir, "events").dc.select("mask", masks.as_text(F.col("mask"), 5).alias("digits"), "cnt")


# --- Further variants and measures.


@query("lattice_with_singles", _FULL["events"] + " select mask, level, common from lat union all select 1::bigint << bit, 1, count(distinct element) from el join bits using (dataset_id) group by bit")
def _(spark, sf_dir):
    """Level 1 comes from the occurrences: the index has shared objects only."""
    bed = Bed(spark, sf_dir, "events")
    singles = definitions.count_objects(bed.occ, None, "global").join(bed.bits, "dataset_id").select(masks.bit(F.col("bit")).alias("mask"), F.lit(1).alias("level"), F.col("rwo").alias("common"))
    return lattice.bottom_up(bed.dc).unionByName(singles)


@query("mask_compression", ctes("lines", CLOSURE, INDEX) + " select (select count(*) from dc) as masks, (select count(*) from ei) as elements, round(100 * (select count(*) from dc) / (select count(*) from ei), 6) as pct")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "lines")
    out = bed.dc.agg(F.count("*").alias("masks")).crossJoin(bed.index.agg(F.count("*").alias("elements")))
    return out.withColumn("pct", F.round(100 * F.col("masks") / F.col("elements"), 6))


@query("choose_traversal", ctes("events", NO_CLOSURE, INDEX) + " select case when (select sum(pow(2, card)) from dc) < 3 * 16 then 'bottom_up' else 'top_down' end as traversal")
def _(spark, sf_dir):
    return spark.createDataFrame([(costs.choose_traversal(Bed(spark, sf_dir, "events").dc, 5),)], "traversal string")


@query("lattice_shape", "select k::int as level, (select round(exp(lgamma(21) - lgamma(k + 1) - lgamma(21 - k)))::bigint) as nodes from generate_series(0, 20) g(k)")
def _(spark, sf_dir):
    return spark.createDataFrame(list(enumerate(costs.lattice_shape(20))), "level int, nodes long")


@query("prefix_savings_pages", ctes("pages", "freq as (select uri[:3] as prefix, dataset_id, count(*) as freq from occ group by 1, 2)") + _SAVINGS.replace(_PREFIX, "uri[:3]"))
def _(spark, sf_dir):
    return prefixes.prefix_savings(fx.pages(spark, sf_dir).occ, prefix_of(F.col("uri"), "first"))


@query("index_stats_supply", ctes("supply", CLOSURE) + """, el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri), n as (select element, count(*) as n, string_agg(dataset_id::varchar, ',' order by dataset_id) as mask from el group by 1)
    select count(*) as objects, count(*) filter (n >= 2) as indexed, count(*) filter (n >= 3) as in_three, count(distinct case when n >= 2 then mask end) as masks from n""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    index = masks.MaskCodec(1 << 20, "ids").build(elements.with_elements(bed.occ, bed.catalog), "element", "dataset_id")
    per = index.groupBy("mask").agg(F.first("card").alias("card"), F.count("*").alias("cnt"))
    return per.agg(F.sum("cnt").alias("objects"), F.sum(F.when(F.col("card") >= 2, F.col("cnt")).otherwise(0)).alias("indexed"), F.sum(F.when(F.col("card") >= 3, F.col("cnt")).otherwise(0)).alias("in_three"), F.count_if(F.col("card") >= 2).alias("masks"))


@query("top_subsets_nations", ctes("nations", CLOSURE, INDEX, nodes_sql(4), COUNTED) + " select mask, level, common from lat where level >= 3 order by common desc, mask limit 10")
def _(spark, sf_dir):
    return discovery.top_subsets(lattice.bottom_up(Bed(spark, sf_dir, "nations").dc, min_level=3, max_level=4, n=25))


@query("triads_of_many_datasets", ctes("supply", CLOSURE) + """, el as (select distinct o.dataset_id, coalesce(c.class_id, o.uri) as element from occ o left join cat c on c.uri = o.uri)
    select a.dataset_id || ',' || b.dataset_id || ',' || c.dataset_id as ids, count(*) as common from el a join el b using (element) join el c using (element) where a.dataset_id < b.dataset_id and b.dataset_id < c.dataset_id group by 1""")
def _(spark, sf_dir):
    bed = Bed(spark, sf_dir, "supply")
    return discovery.connected_sets(bed.occ, bed.catalog, 3)


@query("orders_direct_counts", ctes("orders", NO_CLOSURE, INDEX) + " select mask, card, cnt from dc")
def _(spark, sf_dir):
    return Bed(spark, sf_dir, "orders").dc


@query("posting_orders", ctes("lines_unlinked", _FREQ) + " select count(*) as prefixes, max(n)::bigint as longest, sum(n)::bigint as postings from (select prefix, count(*) as n from freq group by 1)")
def _(spark, sf_dir):
    """A seeded random order holds the same postings."""
    index = prefixes.build_prefix_index(fx.lines(spark, sf_dir, False).occ, "random", seed=3)
    return index.agg(F.count("*").alias("prefixes"), F.max(F.size("postings")).cast("long").alias("longest"), F.sum(F.size("postings")).alias("postings"))


@query("stream_windowed_masks", ctes("events") + ", e as (select strftime(ts, '%Y-%m-%d') as day, user_id, (dense_rank() over (order by event_type) - 1)::int as bit from events) select day, user_id::varchar as element, bit_or(1::bigint << bit)::bigint as mask from e where day < (select max(day) from e) group by 1, 2")
def _(spark, sf_dir):
    """Daily masks of a stream with a watermark; all but the last day have been closed at its end."""
    stage = Stage(spark, "windows")
    rows = fx.read(spark, sf_dir, "events").where("event_type is not null")
    names = rows.select("event_type").distinct().withColumn("bit", (F.row_number().over(Window.orderBy("event_type")) - 1).cast("int"))
    rows = rows.join(F.broadcast(names), "event_type").select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").cast("string").alias("element"), "bit")
    source = f"{stage.root}/source"
    rows.repartitionByRange(4, "ts").sortWithinPartitions("ts").write.mode("overwrite").parquet(source)
    stream = spark.readStream.schema(rows.schema).parquet(source)
    run = maintenance.windowed_masks(stream).writeStream.format("parquet").option("path", f"{stage.root}/out").option("checkpointLocation", f"{stage.root}/log").outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    out = spark.read.schema("start timestamp, element string, mask long").parquet(f"{stage.root}/out")
    last = rows.agg(F.date_format(F.max("ts"), "yyyy-MM-dd")).first()[0]
    return out.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "element", "mask").where(F.col("day") < last)


@query("stream_session_masks", ctes("events") + """, e as (select user_id, ts, (dense_rank() over (order by event_type) - 1)::int as bit from events),
    g as (select *, case when ts <= lag(ts) over w + interval 30 minutes then 0 else 1 end as fresh from e window w as (partition by user_id order by ts)),
    s as (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g),
    m as (select user_id, min(ts) as first, max(ts) as last, bit_or(1::bigint << bit)::bigint as mask from s group by user_id, k)
    select strftime(first, '%Y-%m-%d %H:%M:%S') as begun, user_id::varchar as element, mask from m where last < (select max(ts) from events) - interval 3 hours""")
def _(spark, sf_dir):
    """Masks of sessions of a stream with a watermark; sessions near the end of the stream stay open."""
    rows, last = _event_rows(spark, sf_dir)
    out = _streamed(spark, rows, maintenance.session_masks, "start timestamp, end timestamp, element string, mask long")
    closed = F.unix_micros("end") < last - (3 * 3600 - 1800) * 1_000_000
    return out.where(closed).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("begun"), "element", "mask")


@query("stream_distinct_occurrences", ctes("events") + ", e as (select user_id, (dense_rank() over (order by event_type) - 1)::int as bit, ts from events) select bit as dataset_id, user_id::varchar as element from e group by 1, 2")
def _(spark, sf_dir):
    """First arrivals of each user under each event type; the watermark is as long as the stream, so that each counts once."""
    rows, _ = _event_rows(spark, sf_dir)
    rows = rows.select("ts", "element", F.col("bit").alias("dataset_id"))
    out = _streamed(spark, rows, lambda s: maintenance.distinct_occurrences(s, late="3650 days"), "ts timestamp, element string, dataset_id int")
    return out.select("dataset_id", "element")


def _event_rows(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int]:
    """(ts, element, bit) of the events, and the last time in microseconds."""
    rows = fx.read(spark, sf_dir, "events").where("event_type is not null")
    names = rows.select("event_type").distinct().withColumn("bit", (F.row_number().over(Window.orderBy("event_type")) - 1).cast("int"))
    rows = rows.join(F.broadcast(names), "event_type").select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").cast("string").alias("element"), "bit")
    return rows, rows.agg(F.max(F.unix_micros("ts"))).first()[0]


def _streamed(spark: SparkSession, rows: DataFrame, step: Callable[[DataFrame], DataFrame], shape: str) -> DataFrame:
    """What a streaming step appends when the rows arrive in order of time in several files."""
    stage = Stage(spark, "streamed")
    rows.repartitionByRange(4, "ts").sortWithinPartitions("ts").write.mode("overwrite").parquet(f"{stage.root}/source")
    stream = spark.readStream.schema(rows.schema).parquet(f"{stage.root}/source")
    run = step(stream).writeStream.format("parquet").option("path", f"{stage.root}/out").option("checkpointLocation", f"{stage.root}/log").outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.schema(shape).parquet(f"{stage.root}/out")


@query("op_sessions", "with g as (select user_id, ts, case when ts <= lag(ts) over w + interval 30 minutes then 0 else 1 end as fresh from events window w as (partition by user_id order by ts)), s as (select user_id, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g) select user_id, count(distinct k) as sessions, count(*) as events from s group by 1")
def _(spark, sf_dir):
    rows = fx.read(spark, sf_dir, "events").select("user_id", "ts")
    order = Window.partitionBy("user_id").orderBy("ts")
    gap = F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lag("ts").over(order).cast("timestamp"))
    return rows.withColumn("fresh", F.when(gap <= 1_800_000_000, 0).otherwise(1)).groupBy("user_id").agg(F.sum("fresh").alias("sessions"), F.count("*").alias("events"))


@query("op_top_k_per_group", "select n_nationkey, s_suppkey, place::int as place from (select n_nationkey, s_suppkey, row_number() over (partition by n_nationkey order by s_acctbal desc, s_suppkey) as place from supplier join nation on s_nationkey = n_nationkey) where place <= 3")
def _(spark, sf_dir):
    order = Window.partitionBy("s_nationkey").orderBy(F.desc("s_acctbal"), "s_suppkey")
    rows = fx.read(spark, sf_dir, "supplier").withColumn("place", F.row_number().over(order)).where("place <= 3")
    return rows.select(F.col("s_nationkey").alias("n_nationkey"), "s_suppkey", "place")


@query("op_semi_anti", "select (select count(*) from customer where exists (select 1 from orders where o_custkey = c_custkey)) as with_orders, (select count(*) from customer where not exists (select 1 from orders where o_custkey = c_custkey)) as without_orders")
def _(spark, sf_dir):
    customers, bought = fx.read(spark, sf_dir, "customer"), fx.read(spark, sf_dir, "orders").select("o_custkey").distinct()
    test = customers.c_custkey == bought.o_custkey
    return customers.join(bought, test, "left_semi").agg(F.count("*").alias("with_orders")).crossJoin(customers.join(bought, test, "left_anti").agg(F.count("*").alias("without_orders")))


@query("op_full_outer", ctes("regions") + ", a as (select uri from occ where dataset_id = 0), b as (select uri from occ where dataset_id = 1) select count(*) filter (a.uri is null) as only_right, count(*) filter (b.uri is null) as only_left, count(*) filter (a.uri is not null and b.uri is not null) as both_sides from a full join b on a.uri = b.uri")
def _(spark, sf_dir):
    occ = fx.regions(spark, sf_dir).occ
    a, b = occ.where("dataset_id = 0").select(F.col("uri").alias("x")), occ.where("dataset_id = 1").select(F.col("uri").alias("y"))
    return a.join(b, F.col("x") == F.col("y"), "full_outer").agg(F.count_if(F.col("x").isNull()).alias("only_right"), F.count_if(F.col("y").isNull()).alias("only_left"), F.count_if(F.col("x").isNotNull() & F.col("y").isNotNull()).alias("both_sides"))


@query("op_null_safe_join", "select count(*) as pairs from labels a join labels b on a.doc_id = b.doc_id and a.toxic is not distinct from b.toxic")
def _(spark, sf_dir):
    a = fx.read(spark, sf_dir, "labels")
    b = a.select(F.col("doc_id").alias("d2"), F.col("toxic").alias("t2"))
    return a.join(b, (F.col("doc_id") == F.col("d2")) & F.col("toxic").eqNullSafe(F.col("t2"))).agg(F.count("*").alias("pairs"))


@query("op_grouping_sets", "select coalesce(o_orderstatus, 'all') as status, coalesce(o_orderpriority, 'all') as priority, count(*) as n from orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())")
def _(spark, sf_dir):
    fx.read(spark, sf_dir, "orders").createOrReplaceTempView("linkmesh_orders")
    return spark.sql("SELECT coalesce(o_orderstatus, 'all') AS status, coalesce(o_orderpriority, 'all') AS priority, count(*) AS n FROM linkmesh_orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


@query("op_class_sizes", f"with recursive {fx.PART_LINKS_SQL['A']}, {CLOSURE}, k as (select count(*) as k from cat group by class_id) select k::bigint as size, count(*) as classes, round(sum(count(*)) over (order by k) / sum(count(*)) over (), 6) as share from k group by k")
def _(spark, sf_dir):
    sizes = equivalence.build_catalog(fx.part_links(spark, sf_dir, "A")).groupBy("class_id").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("classes"))
    running = F.sum("classes").over(Window.orderBy("size"))
    return sizes.withColumn("share", F.round(running / F.sum("classes").over(Window.partitionBy()), 6))


@query("op_lag_levels", ctes("lines", CLOSURE, INDEX) + ", s as (select card, sum(cnt)::bigint as objects from dc group by 1) select card, objects, objects - lag(objects, 1, 0) over (order by card) as change from s")
def _(spark, sf_dir):
    sizes = Bed(spark, sf_dir, "lines").dc.groupBy("card").agg(F.sum("cnt").alias("objects"))
    return sizes.withColumn("change", F.col("objects") - F.lag("objects", 1, 0).over(Window.orderBy("card")))


@query("op_range_join", "with s as (select 100 * n as lo, 100 * n + 100 as hi from generate_series(0, 9) g(n)) select lo::bigint as lo, count(*) as n from events join s on value >= lo and value < hi group by 1")
def _(spark, sf_dir):
    """A band is a floor, so the range join is an equi join."""
    rows = fx.read(spark, sf_dir, "events").select((F.floor(F.col("value") / 100) * 100).alias("lo")).where("lo between 0 and 900")
    return rows.groupBy("lo").agg(F.count("*").alias("n"))


@query("op_near_names", "select a.n_name as a, b.n_name as b, levenshtein(a.n_name, b.n_name)::int as distance from nation a join nation b on a.n_nationkey < b.n_nationkey where levenshtein(a.n_name, b.n_name) <= 3")
def _(spark, sf_dir):
    a = fx.read(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("i"), F.col("n_name").alias("a"))
    b = a.select(F.col("i").alias("j"), F.col("a").alias("b"))
    return a.join(F.broadcast(b), F.col("i") < F.col("j")).select("a", "b", F.levenshtein("a", "b").alias("distance")).where("distance <= 3")


@query("op_mask_by_python", ctes("events", NO_CLOSURE, INDEX) + " select element, mask from ei")
def _(spark, sf_dir):
    """The mask as a grouped Arrow aggregate, for collections with no fixed number of datasets."""
    import pandas as pd

    def mask_or(bits):
        out = 0
        for b in bits:
            out |= 1 << int(b)
        return out

    mask_or.__annotations__ = {"bits": pd.Series, "return": int}  # types, where the module's annotations are text
    mask_or = F.pandas_udf(mask_or, "long")
    bed = Bed(spark, sf_dir, "events")
    rows = elements.with_elements(bed.occ, None).join(F.broadcast(bed.bits), "dataset_id")
    return rows.groupBy("element").agg(mask_or("bit").alias("mask")).where(F.bit_count("mask") >= 2)
