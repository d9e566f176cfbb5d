"""Equivalence catalogs: the symmetric and transitive closure of links, kept as classes.

A catalog is (uri, class_id) with the smallest member as class id. ``build_catalog`` has
these methods, all with the same result:

* hook: forests in each task, then hooking rounds on shrinking edges (module components);
  the default at scale;
* star: alternating large-star and small-star contraction of the tasks' forests;
* partition_merge: each partition keeps a spanning forest of its links, partitions are
  merged in pairs while that shrinks them, and star contraction ends the work;
* label_prop: minimum labels along edges, a round per step of the longest chain;
* signature: the incremental one-pass method with its five cases, in one process;
* dfs: depth-first search over an adjacency in one process; refuses large inputs.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkmesh import schemas
from linkmesh.operators.components import connected_components, forest
from linkmesh.staging import Stage

#: Links that a single process may hold.
LOCAL_LIMIT = 10_000_000
#: Members of a block of a class whose pairs are listed, and pairs that a task gives.
PAIR_BLOCK = 1024
#: Links that a recursive query closes without contracting them.
RECURSION_LINKS = 100_000
PAIRS_IN_TASK = 1_000_000


def equivalence_links(triples: DataFrame, predicate: str) -> DataFrame:
    """Links (dataset_id, u, v) stated by triples with this predicate."""
    return triples.where((F.col("p") == predicate) & F.col("o_is_uri")).select("dataset_id", F.col("s").alias("u"), F.col("o").alias("v"))


def links_of(links: DataFrame, datasets: list[int] | None = None) -> DataFrame:
    """Distinct links (u, v) stated by any of these datasets, or by any at all."""
    if datasets is not None:
        links = links.where(F.col("dataset_id").isin(datasets))
    return links.select("u", "v").where("u is not null and v is not null").distinct()


def occurrences_from_triples(triples: DataFrame, include_link_ends: bool = True, predicate: str | None = None) -> DataFrame:
    """Distinct (dataset_id, uri) of subjects and of objects that are URIs."""
    if not include_link_ends and predicate is not None:
        triples = triples.where(F.col("p") != predicate)
    ends = triples.select("dataset_id", F.col("s").alias("uri")).unionAll(triples.where("o_is_uri").select("dataset_id", F.col("o").alias("uri")))
    return ends.where("uri is not null").distinct()


@dataclass
class CatalogTrace:
    """How often each of the five cases occurred, and how many members were relabelled."""

    new: int = 0
    left: int = 0
    right: int = 0
    noop: int = 0
    merge: int = 0
    relabelled: int = 0


@dataclass
class LocalSignatureCatalog:
    """Incremental closure: one look at each link, ids in order of arrival, lower id wins."""

    signature: dict[str, int] = field(default_factory=dict)
    members: dict[int, list[str]] = field(default_factory=dict)
    trace: CatalogTrace = field(default_factory=CatalogTrace)
    issued: int = 0

    def add(self, u: str, v: str) -> None:
        known = self.signature.get(u), self.signature.get(v)
        match known:
            case (None, None):
                self.issued += 1
                self._put(self.issued, u, v)
                self.trace.new += 1
            case (held, None):
                self._put(held, v)
                self.trace.left += 1
            case (None, held):
                self._put(held, u)
                self.trace.right += 1
            case (a, b) if a == b:
                self.trace.noop += 1
            case (a, b):
                keep, drop = sorted((a, b))
                moved = self.members.pop(drop)
                self._put(keep, *moved)
                self.trace.merge += 1
                self.trace.relabelled += len(moved)

    def _put(self, number: int, *uris: str) -> None:
        own = self.members.setdefault(number, [])
        for uri in dict.fromkeys(uris):
            if self.signature.get(uri) != number:
                own.append(uri)
            self.signature[uri] = number

    def extend(self, links: Iterable[tuple[str, str]]) -> LocalSignatureCatalog:
        for u, v in links:
            self.add(u, v)
        return self

    def catalog(self) -> dict[str, str]:
        """uri to smallest member of its class."""
        return {u: low for m in self.members.values() for low in [min(m)] for u in m}


def dfs_components(links: list[tuple[str, str]], most: int = 10_000_000) -> dict[str, str]:
    """Classes by depth-first search over compressed adjacency; the whole graph in memory."""
    if len(links) > most:
        raise MemoryError(f"{len(links)} links exceed the limit of {most} for the in-memory search")
    names, code = np.unique(np.array([x for pair in links for x in pair], dtype=object), return_inverse=True) if links else (np.array([]), np.array([], int))
    a, b = code[0::2], code[1::2]
    source, target = np.concatenate([a, b]), np.concatenate([b, a])
    order = np.argsort(source, kind="stable")
    target = target[order]
    first = np.concatenate([[0], np.cumsum(np.bincount(source, minlength=len(names)))])
    label = np.full(len(names), -1)
    for root in range(len(names)):  # names are sorted: the root is the smallest member
        if label[root] >= 0:
            continue
        label[root] = root
        stack = [root]
        while stack:
            node = stack.pop()
            for other in target[first[node] : first[node + 1]]:
                if label[other] < 0:
                    label[other] = root
                    stack.append(int(other))
    return {str(n): str(names[l]) for n, l in zip(names, label)}


def _local(spark: SparkSession, links: DataFrame, method) -> DataFrame:
    if links.count() > LOCAL_LIMIT:
        raise MemoryError(f"over {LOCAL_LIMIT} links; use a distributed method")
    rows = links.toArrow()
    found = method(list(zip(rows.column("u").to_pylist(), rows.column("v").to_pylist())))
    return spark.createDataFrame(pa.table({"uri": pa.array(list(found), pa.string()), "class_id": pa.array(list(found.values()), pa.string())}), schemas.CATALOG)


def _large_star(edges: DataFrame, stage: Stage) -> DataFrame:
    """Every larger neighbour of a node is linked to the smallest of the node's neighbourhood."""
    both = stage.put(edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "both")
    low = stage.put(both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m")), "low")
    return both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a != b").distinct()


def _small_star(edges: DataFrame, stage: Stage) -> DataFrame:
    """A node and its smaller neighbours are linked to the smallest of them."""
    down = stage.put(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a != b").distinct(), "down")
    low = stage.put(down.groupBy("a").agg(F.min("b").alias("m")), "low")
    linked = down.join(low, "a")
    return linked.select(F.col("b").alias("a"), F.col("m").alias("b")).unionAll(low.select("a", F.col("m").alias("b"))).where("a != b").distinct()


def star_contraction(edges: DataFrame, stage: Stage, max_rounds: int = 100) -> DataFrame:
    """(node, root) of edges (a, b) without self loops, by alternating stars."""
    sign = None
    for _ in range(max_rounds):
        edges = stage.put(_small_star(stage.put(_large_star(edges, stage), "large"), stage), "small")
        now = tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first())
        if now == sign:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
        sign = now
    raise RuntimeError(f"star contraction did not settle in {max_rounds} rounds")


def _label_propagation(edges: DataFrame, stage: Stage, max_rounds: int = 100_000) -> DataFrame:
    both = stage.put(edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "both")
    labels = stage.put(both.select(F.col("a").alias("node")).distinct().withColumn("root", F.col("node")), "labels")
    for _ in range(max_rounds):
        offers = both.join(labels, both.b == labels.node).groupBy("a").agg(F.min("root").alias("offer"))
        fresh = labels.join(offers, labels.node == offers.a).select("node", F.least("root", "offer").alias("root"), (F.col("offer") < F.col("root")).alias("moved"))
        labels = stage.put(fresh, "labels")
        if not labels.where("moved").limit(1).count():
            return labels.select("node", "root")
        labels = labels.drop("moved")
    raise RuntimeError("labels did not settle")


def build_catalog(links: DataFrame, method: str = "hook") -> DataFrame:
    """Close links (u, v); other columns, repeats, directions and nulls do not matter.

    A link from a URI to itself makes a class of one. No links give an empty catalog.
    """
    spark = links.sparkSession
    pairs = links_of(links)
    if method == "signature":
        return _local(spark, pairs, lambda rows: LocalSignatureCatalog().extend(rows).catalog())
    if method == "dfs":
        return _local(spark, pairs, dfs_components)
    stage = Stage(spark, f"catalog-{method}")
    if method == "hook":
        out = connected_components(pairs, "u", "v", stage)
        return out.select(F.col("node").alias("uri"), F.col("label").alias("class_id"))
    edges = pairs.select(F.greatest("u", "v").alias("a"), F.least("u", "v").alias("b")).distinct()
    proper = edges.where("a != b")
    if method == "star":
        found = star_contraction(stage.put(forest(proper, False), "forest"), stage)
    elif method == "label_prop":
        found = _label_propagation(proper, stage)
    elif method == "partition_merge":
        parts = proper.rdd.getNumPartitions()
        held, size = stage.put(forest(proper, False), "forest"), None
        while parts > 1:
            parts = max(1, parts // 2)
            fresh = stage.put(forest(held.repartition(parts, F.xxhash64("b")), False), "forest")
            now = fresh.count()
            held = fresh
            if size is not None and now > 0.9 * size:
                break
            size = now
        found = star_contraction(held, stage)
    else:
        raise ValueError(f"unknown method {method!r}")
    found = found.where("node != root")
    alone = edges.select(F.col("a").alias("node")).unionAll(edges.select(F.col("b").alias("node"))).distinct()
    out = alone.join(found, "node", "left")
    return stage.put(out.select(F.col("node").alias("uri"), F.coalesce("root", "node").alias("class_id")), "catalog")


def extend_catalog(catalog: DataFrame, new_links: DataFrame, method: str = "hook") -> DataFrame:
    """Insert a batch of links into a catalog: only classes that the batch joins are relabelled."""
    pairs = links_of(new_links)
    left = pairs.join(catalog.select(F.col("uri").alias("u"), F.col("class_id").alias("cu")), "u", "left")
    both = left.join(catalog.select(F.col("uri").alias("v"), F.col("class_id").alias("cv")), "v", "left")
    ids = both.select(F.coalesce("cu", "u").alias("u"), F.coalesce("cv", "v").alias("v"))
    merged = build_catalog(ids, method).withColumnRenamed("class_id", "target")
    old = catalog.join(merged.withColumnRenamed("uri", "class_id"), "class_id", "left").select("uri", F.coalesce("target", "class_id").alias("class_id"))
    ends = pairs.select(F.col("u").alias("uri")).unionAll(pairs.select(F.col("v").alias("uri"))).distinct()
    fresh = ends.join(catalog.select("uri"), "uri", "left_anti").join(merged, "uri").select("uri", F.col("target").alias("class_id"))
    return old.unionByName(fresh)


def closure_recursive_sql(spark: SparkSession, chains: DataFrame) -> DataFrame:
    """Catalog of oriented chains u < v, where each uri has at most one predecessor, by a recursive query.

    Jumps of 1, 2, 4, ... links are joined from those of half the length. The query descends
    from each root by jumps that get shorter, so that it reaches every uri once, by the binary
    digits of its depth, and recurses as often as the longest chain's depth has digits.

    More than ``RECURSION_LINKS`` links are contracted first: in each round every uri tosses a
    coin, and those with tails whose predecessor has heads are taken out, a quarter of all. Their
    successors follow the predecessor, and they get its class when the rest is closed.
    """
    stage = Stage(spark, "catalog-recursive")
    step = stage.put(chains.select("u", "v").where("u is not null and v is not null").distinct(), "links")
    taken, limit = [], step.count()
    while limit > RECURSION_LINKS and len(taken) < 64:
        heads = [F.pmod(F.xxhash64(c, F.lit(len(taken))), F.lit(2)) == 1 for c in ("u", "v")]
        out = step.where(heads[0] & ~heads[1])
        taken.append(out)
        stays = step.where(~(heads[0] & ~heads[1])).join(out.select(F.col("u").alias("before"), F.col("v").alias("u")), "u", "left")
        step = stage.put(stays.select(F.coalesce("before", "u").alias("u"), "v"), "contracted")
        limit = step.count()
    links = step
    jumps = [step.withColumn("step", F.lit(0))]
    while not step.isEmpty():
        if 1 << len(jumps) - 1 > limit:
            raise ValueError("the links form a cycle")
        step = stage.put(step.select("u", F.col("v").alias("w")).join(step.select(F.col("u").alias("w"), "v"), "w").select("u", "v"), f"jumps{len(jumps)}")
        jumps.append(step.withColumn("step", F.lit(len(jumps))))
    # Each round of the recursion reads all jumps: a table of few files keeps rounds short.
    files = spark.sparkContext.defaultParallelism
    stage.put(reduce(DataFrame.unionAll, jumps).repartition(files, "u"), "all-jumps").createOrReplaceTempView("linkmesh_jumps")
    links.createOrReplaceTempView("linkmesh_chains")
    held = spark.conf.get("spark.sql.cteRecursionRowLimit", None)
    # A large catalog has more rows than a session lets a recursion give.
    spark.conf.set("spark.sql.cteRecursionRowLimit", "-1")
    try:
        catalog = stage.put(
            spark.sql(
                f"""WITH RECURSIVE reach(root, uri, step) MAX RECURSION LEVEL {len(jumps) + 1} AS (
                      SELECT DISTINCT c.u, c.u, {len(jumps)} FROM linkmesh_chains c LEFT ANTI JOIN linkmesh_chains p ON p.v = c.u
                      UNION ALL
                      SELECT r.root, j.v, j.step FROM reach r JOIN linkmesh_jumps j ON j.u = r.uri AND j.step < r.step)
                    SELECT uri, min(root) AS class_id FROM reach GROUP BY uri"""
            ),
            "catalog",
        )
    finally:
        if held is None:
            spark.conf.unset("spark.sql.cteRecursionRowLimit")
        else:
            spark.conf.set("spark.sql.cteRecursionRowLimit", held)
    for out in reversed(taken):
        # A predecessor without a class is a root whose links were all taken out.
        back = out.join(catalog.withColumnRenamed("uri", "u"), "u", "left").withColumn("root", F.coalesce("class_id", "u"))
        alone = out.select("u").distinct().join(catalog.select(F.col("uri").alias("u")), "u", "left_anti")
        catalog = stage.put(catalog.unionAll(back.select("v", "root")).unionAll(alone.select("u", F.col("u").alias("root"))), "catalog")
    return catalog


def with_class_numbers(catalog: DataFrame, kind: str = "dense") -> DataFrame:
    """The catalog with ``class_no``: dense numbers 0, 1, ... in the order of class ids, or a hash of the class id.

    Dense numbers come from a sort by ranges: each range counts its classes, and a sum over
    the few ranges says where it starts. Hashes need no shuffle; two classes share one with a
    probability of classes**2 / 2**65.
    """
    if kind == "hash":
        return catalog.withColumn("class_no", F.xxhash64("class_id"))
    if kind != "dense":
        raise ValueError(f"unknown kind {kind!r}")
    stage = Stage(catalog.sparkSession, "class-numbers")
    parts = catalog.sparkSession.sparkContext.defaultParallelism * 4
    classes = catalog.select("class_id").distinct().repartitionByRange(parts, "class_id").sortWithinPartitions("class_id")
    placed = stage.put(classes.withColumn("at", F.monotonically_increasing_id()), "classes")
    part, row = F.shiftright("at", 33), F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = {r["part"]: r["n"] for r in placed.groupBy(part.alias("part")).agg(F.count("*").alias("n")).collect()}
    starts, total = [], 0
    for p in range(max(sizes, default=-1) + 1):
        starts.append(total)
        total += sizes.get(p, 0)
    start = F.element_at(F.array(*[F.lit(x).cast("long") for x in starts or [0]]), (part + 1).cast("int"))
    return catalog.join(placed.select("class_id", (start + row).alias("class_no")), "class_id").select("uri", "class_id", "class_no")


def class_members(catalog: DataFrame) -> DataFrame:
    """(class_id, size, members): the inverse of a catalog."""
    return catalog.groupBy("class_id").agg(F.count("*").alias("size"), F.sort_array(F.collect_list("uri")).alias("members"))


def equivalents(catalog: DataFrame, uris: DataFrame) -> DataFrame:
    """(uri, equivalent): all members of each URI's class, itself included; none if it is in no link."""
    own = uris.select("uri").distinct().join(catalog, "uri")
    return own.join(catalog.select(F.col("uri").alias("equivalent"), "class_id"), "class_id").select("uri", "equivalent")


def equivalents_in(links: DataFrame, uris: DataFrame, datasets: list[int] | None = None, method: str = "hook") -> DataFrame:
    """``equivalents`` under the links that only these datasets state, or all of them."""
    return equivalents(build_catalog(links_of(links, datasets), method), uris)


def inferred_links(catalog: DataFrame, links: DataFrame) -> DataFrame:
    """One row (asserted, inferred, pct): unordered links, those that the closure adds, in percent."""
    pairs = links_of(links).where("u != v").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct().agg(F.count("*").alias("asserted"))
    closed = catalog.groupBy("class_id").agg(F.count("*").alias("k")).agg(F.coalesce(F.sum(F.expr("k * (k - 1) div 2")), F.lit(0)).alias("closed"))
    return pairs.crossJoin(closed).select("asserted", (F.col("closed") - F.col("asserted")).alias("inferred"), F.round(100 * (F.col("closed") - F.col("asserted")) / F.col("asserted"), 6).alias("pct"))


def closure_pairs(catalog: DataFrame) -> DataFrame:
    """All unordered pairs of the closure.

    Members of a class are dealt to blocks, and two blocks meet in one row, so that a large
    class is spread over tasks that give about ``PAIRS_IN_TASK`` pairs each.
    """
    stage = Stage(catalog.sparkSession, "closure-pairs")
    sizes = stage.put(catalog.groupBy("class_id").agg(F.count("*").alias("k")).where("k > 1"), "sizes")
    pairs = sizes.agg(F.sum(F.expr("k / 2 * (k - 1)"))).first()[0] or 0
    tasks = min(max(1, int(pairs // PAIRS_IN_TASK)), 100_000)
    blocks = sizes.select("class_id", F.ceil(F.col("k") / PAIR_BLOCK).cast("int").alias("blocks"))
    dealt = catalog.join(blocks, "class_id").withColumn("i", F.pmod(F.xxhash64("uri"), F.col("blocks")).cast("int"))
    held = stage.put(dealt.groupBy("class_id", "blocks", "i").agg(F.collect_list("uri").alias("members")), "blocks")
    ours = held.select("class_id", "i", F.col("members").alias("ours"), F.explode(F.sequence("i", F.col("blocks") - 1)).alias("j"))
    met = ours.join(held.select("class_id", F.col("i").alias("j"), F.col("members").alias("theirs")), ["class_id", "j"])
    met = met.repartition(tasks, "class_id", "i", "j")
    each = met.select("i", "j", "theirs", F.explode("ours").alias("x")).select("i", "j", "x", F.explode("theirs").alias("y"))
    return each.where("i < j or x < y").select(F.least("x", "y").alias("uri"), F.greatest("x", "y").alias("other"))


def catalog_stats(catalog: DataFrame, links: DataFrame) -> DataFrame:
    """One row: links, catalog_uris, classes, mean_class, largest_class, asserted, inferred, pct."""
    sizes = catalog.groupBy("class_id").agg(F.count("*").alias("k"))
    size = sizes.agg(F.coalesce(F.sum("k"), F.lit(0)).alias("catalog_uris"), F.count("*").alias("classes"), F.round(F.sum("k") / F.count("*"), 6).alias("mean_class"), F.max("k").alias("largest_class"))
    return links_of(links).agg(F.count("*").alias("links")).crossJoin(size).crossJoin(inferred_links(catalog, links))
