"""Worked examples, closed forms and properties of the connectivity methods."""

import itertools
import math
import random

import pytest
from pyspark.sql import functions as F

from linkmesh.functions import masks
from linkmesh.functions.uris import prefix_of
from linkmesh.operators import approx, baselines, costs, definitions, discovery, elements, equivalence, lattice, prefixes
from linkmesh.plans import sql as plans

TOY = {1: "w:a w:b w:c w:d w:e n:1", 2: "h:a h:b h:q h:r w:c w:d", 3: "y:a y:s y:t w:b w:e w:c", 4: "g:b g:u w:a w:d w:e w:c"}
TOY_LINKS = [("y:a", "h:a"), ("w:a", "h:a"), ("g:b", "h:b"), ("h:b", "w:b"), ("n:1", "g:u")]
TOY_LATTICE = {"1111": 3, "0111": 3, "1110": 3, "1011": 4, "1101": 4, "0011": 4, "0101": 4, "0110": 3, "1001": 6, "1010": 4, "1100": 4}


@pytest.fixture(scope="module")
def toy(spark):
    occ = spark.createDataFrame([(d, u) for d, us in TOY.items() for u in us.split()], "dataset_id int, uri string")
    links = spark.createDataFrame([(1, u, v) for u, v in TOY_LINKS], "dataset_id int, u string, v string")
    return occ, links, equivalence.build_catalog(links)


@pytest.fixture(scope="module")
def toy_counts(toy):
    occ, _, catalog = toy
    return elements.direct_counts(elements.build_element_index(occ, catalog)).cache()


def as_dict(df, key, value):
    return {r[key]: r[value] for r in df.collect()}


# --- Catalogs.


def test_merge_trace():
    c = equivalence.LocalSignatureCatalog().extend([("u1", "u2"), ("u3", "u4"), ("u5", "u6"), ("u3", "u7"), ("u1", "u3")])
    assert {k: sorted(v) for k, v in c.members.items()} == {1: ["u1", "u2", "u3", "u4", "u7"], 3: ["u5", "u6"]}
    assert (c.trace.new, c.trace.left, c.trace.right, c.trace.noop, c.trace.merge, c.trace.relabelled) == (3, 1, 0, 0, 1, 3)
    c.add("u7", "u1")
    c.add("u9", "u5")
    assert (c.trace.noop, c.trace.right) == (1, 1)


def test_transitivity_and_local_objects(spark):
    links = spark.createDataFrame([(0, "u1", "u3"), (0, "u1", "u4")], "dataset_id int, u string, v string")
    catalog = equivalence.build_catalog(links)
    assert {r["uri"] for r in equivalence.equivalents(catalog, spark.createDataFrame([("u3",)], "uri string")).select(F.col("equivalent").alias("uri")).collect()} == {"u1", "u3", "u4"}
    occ = spark.createDataFrame([(0, f"u{i}") for i in range(1, 6)], "dataset_id int, uri string")
    assert definitions.count_objects(occ, links, "local").first()["rwo"] == 3
    assert equivalence.equivalents(catalog, spark.createDataFrame([("u2",)], "uri string")).count() == 0


METHODS = ("hook", "star", "partition_merge", "label_prop", "signature", "dfs")


@pytest.mark.parametrize("method", METHODS)
def test_catalog_methods_agree(spark, method):
    rng = random.Random(4)
    rows = [(f"n{rng.randrange(60)}", f"n{rng.randrange(60)}") for _ in range(45)] + [("self", "self"), ("a", "b"), ("b", "a"), ("a", "b"), (None, "x")]
    links = spark.createDataFrame([(0, u, v) for u, v in rows], "dataset_id int, u string, v string").repartition(4)
    want = equivalence.LocalSignatureCatalog().extend([r for r in rows if None not in r]).catalog()
    assert as_dict(equivalence.build_catalog(links, method), "uri", "class_id") == want
    assert equivalence.build_catalog(links.where("false"), method).count() == 0


def test_catalog_extension_equals_one_build_and_is_idempotent(spark):
    rng = random.Random(5)
    rows = [(0, f"n{rng.randrange(40)}", f"n{rng.randrange(40)}") for _ in range(40)]
    links = spark.createDataFrame(rows, "dataset_id int, u string, v string")
    whole = as_dict(equivalence.build_catalog(links), "uri", "class_id")
    first = equivalence.build_catalog(spark.createDataFrame(rows[:15], links.schema))
    both = equivalence.extend_catalog(first, spark.createDataFrame(rows[15:], links.schema))
    assert as_dict(both, "uri", "class_id") == whole
    assert as_dict(equivalence.extend_catalog(both, links), "uri", "class_id") == whole


def test_recursive_catalog_of_chains_deeper_than_1000(spark):
    rows = [(f"a{i:05}", f"a{i + 1:05}") for i in range(2500)] + [("b0", "b1"), ("b0", "b2"), ("b2", "b3"), ("b2", "b4"), (None, "c0"), ("b2", "b4")]
    found = as_dict(equivalence.closure_recursive_sql(spark, spark.createDataFrame(rows, "u string, v string")), "uri", "class_id")
    assert found == {f"a{i:05}": "a00000" for i in range(2501)} | {f"b{i}": "b0" for i in range(5)}
    assert equivalence.closure_recursive_sql(spark, spark.createDataFrame([], "u string, v string")).count() == 0


def test_recursive_catalog_contracts_many_links(spark, monkeypatch):
    monkeypatch.setattr(equivalence, "RECURSION_LINKS", 100, raising=False)
    staged, put = [], equivalence.Stage.put

    def noted(self, df, name, by=None):
        out = put(self, df, name, by)
        staged.append((name, out.count()))
        return out

    monkeypatch.setattr(equivalence.Stage, "put", noted)
    rows = [(f"a{i:05}", f"a{i + 1:05}") for i in range(300)] + [(f"b{(i - 1) // 3}", f"b{i}") for i in range(1, 100)] + [(f"c{i}", f"d{i}") for i in range(40)]
    found = as_dict(equivalence.closure_recursive_sql(spark, spark.createDataFrame(rows, "u string, v string")), "uri", "class_id")
    assert found == {f"a{i:05}": "a00000" for i in range(301)} | {f"b{i}": "b0" for i in range(100)} | {f"{x}{i}": f"c{i}" for i in range(40) for x in "cd"}
    # The jumps are those of the links that are left, not of all 439.
    assert max(n for name, n in staged if name.startswith("jumps")) <= 100


def test_closure_pairs_are_all_given(spark, monkeypatch):
    catalog = spark.range(1500).selectExpr("concat('u', id) as uri", "'u0' as class_id").unionAll(spark.sql("select 'x', 'x' union all select 'y', 'x' union all select 'z', 'z'"))
    pairs = equivalence.closure_pairs(catalog)
    assert pairs.count() == 1500 * 1499 // 2 + 1 and pairs.where("uri < other").distinct().count() == 1500 * 1499 // 2 + 1
    monkeypatch.setattr(equivalence, "PAIR_BLOCK", 7)
    monkeypatch.setattr(equivalence, "PAIRS_IN_TASK", 1000)
    pairs = equivalence.closure_pairs(catalog.where("uri < 'u13'"))
    members = sorted(r["uri"] for r in catalog.where("class_id = 'u0' and uri < 'u13'").collect())
    assert sorted(map(tuple, pairs.collect())) == list(itertools.combinations(members, 2))


def test_depth_first_search_refuses_large_graphs():
    with pytest.raises(MemoryError):
        equivalence.dfs_components([("a", "b")] * 11, most=10)


# --- The toy collection.


def test_toy_counts_and_lattice(spark, toy, toy_counts):
    occ, links, catalog = toy
    text = lambda m: format(m, "04b")[::-1]
    assert {text(m): c for m, c in as_dict(toy_counts, "mask", "cnt").items()} == {"1111": 3, "1101": 1, "1011": 1, "1001": 1}
    assert costs.check_cost(toy_counts).first()["check_cost"] == 36
    bits = masks.with_bits(occ)
    index = elements.build_element_index(occ, catalog)
    ways = {
        "explode": lattice.explode_subsets(toy_counts), "top_down": lattice.top_down(toy_counts), "sweep": lattice.bit_sweep(toy_counts, 4), "bottom_up": lattice.bottom_up(toy_counts),
        "level_wise": lattice.level_wise(toy_counts), "scan": lattice.by_scan(toy_counts, lattice.all_nodes(spark, 4)), "index_scan": lattice.by_index_scan(index, lattice.all_nodes(spark, 4)),
        "table_function": plans.lattice_by_table_function(spark, toy_counts), "binary_search": baselines.intersections_straightforward(elements.with_elements(occ, catalog), bits),
        "semi_joins": baselines.intersections_by_semi_joins(elements.with_elements(occ, catalog), bits, [m for m in range(16) if m.bit_count() > 1]),
    }
    for name, df in ways.items():
        assert {text(m): c for m, c in as_dict(df, "mask", "common").items()} == TOY_LATTICE, name
    assert sorted(lattice.up_sets(toy_counts, spark.createDataFrame([(9,)], "mask long")).first()["up"]) == [9, 11, 13, 15]
    row = definitions.check_object_identity(occ, catalog).first()
    assert (row["objects"], row["uris"], row["holds"]) == (10, 15, True)
    assert definitions.check_inclusions(occ, catalog, [1, 4]).count() == 0


def test_toy_probes(toy):
    occ, _, catalog = toy
    freq = prefixes.prefix_freq(occ)
    assert elements.probe_count(occ, freq, catalog).first()["probes"] == 3
    deferred = as_dict(elements.build_element_index(occ, catalog, freq), "element", "mask")
    assert as_dict(elements.build_element_index(occ, catalog, freq, "probe"), "element", "mask") == deferred
    postings = {r["prefix"]: [(p["dataset_id"], p["freq"]) for p in r["postings"]] for r in prefixes.build_prefix_index(occ).collect()}
    assert postings["w:"] == [(2, 2), (3, 3), (4, 4), (1, 5)]


def test_linked_uri_with_exclusive_prefix_survives(spark):
    occ = spark.createDataFrame([(1, "a:x"), (2, "b:y"), (1, "a:z")], "dataset_id int, uri string")
    catalog = equivalence.build_catalog(spark.createDataFrame([("a:x", "b:y")], "u string, v string").withColumn("dataset_id", F.lit(1)))
    freq = prefixes.prefix_freq(occ)
    assert as_dict(elements.build_element_index(occ, catalog, freq), "element", "card") == {"a:x": 2}
    assert as_dict(elements.build_element_index(occ, catalog, freq, "probe"), "element", "card") == {"a:x": 2}


# --- Probes and costs.


def test_worst_case_by_order(spark):
    freq = spark.createDataFrame([("p", 1, 1_000_000), ("p", 2, 5_000), ("p", 3, 10_000)], "prefix string, dataset_id int, freq long")
    got = {order: elements.worst_case_probes(freq, list(order)).first()["probes"] for order in itertools.permutations((1, 2, 3))}
    assert got == {(1, 2, 3): 2_005_000, (1, 3, 2): 2_010_000, (2, 1, 3): 1_010_000, (2, 3, 1): 20_000, (3, 1, 2): 1_020_000, (3, 2, 1): 25_000}
    assert elements.worst_case_probes(freq, "asc").first()["probes"] == min(got.values())


def simulate_probes(sets, order, prefix):
    """Probes of the scan itself: datasets by id, postings walked from the top down to one's own."""
    freq = {}
    for d, uris in sets.items():
        for u in uris:
            freq.setdefault(prefix(u), {}).setdefault(d, 0)
            freq[prefix(u)][d] += 1
    postings = {p: sorted(f, key=lambda d: (order(f[d], d), d)) for p, f in freq.items()}
    seen, probes = set(), 0
    for d in sorted(sets):
        for u in sorted(sets[d]):
            if u in seen:
                continue
            own = postings[prefix(u)]
            for other in reversed(own):
                if other == d:
                    break
                probes += 1
                if u in sets[other]:
                    seen.add(u)
                    break
    return probes


@pytest.mark.parametrize("name,order", [("asc", lambda f, d: f), ("desc", lambda f, d: -f)])
def test_probe_count_equals_the_scan(spark, name, order):
    rng = random.Random(6)
    sets = {d: {f"p{rng.randrange(4)}:{rng.randrange(30)}" for _ in range(rng.randint(5, 60))} for d in range(6)}
    occ = spark.createDataFrame([(d, u) for d, us in sets.items() for u in us], "dataset_id int, uri string")
    freq = prefixes.prefix_freq(occ)
    actual = elements.probe_count(occ, freq, None, name).first()["probes"]
    assert actual == simulate_probes(sets, order, lambda u: u.split(":")[0])
    assert actual <= elements.worst_case_probes(freq, name).first()["probes"]


def test_crossovers_and_shapes():
    assert [costs.crossover(m) for m in (1.0, 1.2, 1.4, 1.6, 1.8, 2.0)] == [7, 9, 11, 17, None, None]
    assert costs.edge_counts(10) == {"top_down": 5120, "bottom_up": 1024, "extra": 4096}
    assert sum(costs.lattice_shape(12)) == 4096
    assert elements.choose_encoding(300, 3) == "postings" and elements.choose_encoding(300, 40) == "bitmap"


def test_bottom_up_nodes_once_and_invariants(spark):
    rng = random.Random(7)
    rows = {}
    for _ in range(150):
        m = rng.getrandbits(9) & rng.getrandbits(9) | rng.getrandbits(9) & rng.getrandbits(9)
        if m.bit_count() > 1:
            rows[m] = rows.get(m, 0) + rng.randint(1, 9)
    dc = spark.createDataFrame([(m, m.bit_count(), c) for m, c in rows.items()], "mask long, card int, cnt long")
    nodes = lattice.bottom_up(dc, n=9)
    assert nodes.count() == nodes.select("mask").distinct().count()
    whole = as_dict(nodes, "mask", "common")
    assert whole == as_dict(lattice.explode_subsets(dc), "mask", "common")
    assert all(whole[m] <= whole[m & ~(1 << i)] for m in whole for i in range(9) if m >> i & 1 and m.bit_count() > 2)
    # Moebius inversion gives the direct counts back.
    for m in whole:
        assert sum((-1) ** (s.bit_count() - m.bit_count()) * c for s, c in whole.items() if s & m == m) == rows.get(m, 0)
    row = costs.check_up_sizes(dc, nodes).first()
    assert row["expected"] == row["actual"]
    mixed = as_dict(lattice.bottom_up(dc, min_common=60, full_levels=3, n=9), "mask", "common")
    assert mixed == {m: c for m, c in whole.items() if m.bit_count() <= 3 or c >= 60}
    assert as_dict(lattice.level_wise(dc, min_common=60), "mask", "common") == {m: c for m, c in whole.items() if c >= 60}
    assert lattice.bottom_up(dc, min_common=10**9).count() == 0
    some = lattice.restrict_to(dc, 0b111)
    assert as_dict(lattice.explode_subsets(some), "mask", "common") == {m: c for m, c in whole.items() if m < 8}
    adaptive = lattice.AdaptiveLattice(dc)
    assert all(adaptive.node(m) == c for m, c in sorted(whole.items(), key=lambda x: x[0].bit_count())) and adaptive.reused > 0
    assert lattice.restrict_to(dc, 0b1).count() == 0


def test_bottom_up_without_broadcast(spark, monkeypatch, toy_counts):
    want = as_dict(lattice.bottom_up(toy_counts), "mask", "common")
    monkeypatch.setattr(lattice, "BROADCAST_MASKS", 0)
    assert as_dict(lattice.bottom_up(toy_counts), "mask", "common") == want


def test_unlimited_lattices_are_refused(spark):
    dc = spark.createDataFrame([((1 << 40) - 1, 40, 1)], "mask long, card int, cnt long")
    with pytest.raises(ValueError):
        lattice.explode_subsets(dc)
    assert lattice.explode_subsets(dc, 2, 2).count() == math.comb(40, 2)


@pytest.mark.parametrize("n", [63, 64, 300])
def test_mask_encodings(spark, n):
    rows = spark.createDataFrame([("x", 0), ("x", n - 1), ("y", 3), ("x", 0)], "element string, bit int")
    for encoding in ("long", "words", "ids"):
        if encoding == "long" and n > 63:
            with pytest.raises(ValueError):
                masks.MaskCodec(n, encoding)
            continue
        codec = masks.MaskCodec(n, encoding)
        built = codec.build(rows, "element", "bit")
        assert as_dict(built, "element", "card") == {"x": 2, "y": 1}
        assert [r["element"] for r in built.where(codec.includes(F.col("mask"), [0, n - 1])).collect()] == ["x"]


def test_masks_of_very_many_datasets(spark):
    n = 60_000
    rows = [("x", 0), ("x", 62), ("x", 63), ("x", n - 1), ("x", 0), ("y", 3), ("y", 125), ("z", 126), ("z", 5000)]
    codec = masks.MaskCodec(n)
    built = codec.build(spark.createDataFrame(rows, "element string, bit int"), "element", "bit")
    assert {r["element"]: (r["w0"], r["w1"], r["card"]) for r in built.select("element", "card", masks.word(built, 0).alias("w0"), masks.word(built, 1).alias("w1")).collect()} == {"x": (1 | 1 << 62, 1, 4), "y": (8, 1 << 62, 2), "z": (0, 0, 2)}
    assert [r["element"] for r in built.where(codec.includes(F.col("mask"), [0, 63, n - 1])).collect()] == ["x"]
    assert built.where(codec.includes(F.col("mask"), [])).count() == 3


# --- Questions.


def test_lookup_and_exports(spark, toy, toy_counts):
    occ, links, catalog = toy
    triples = spark.createDataFrame([(1, "w:a", "p", "x", False), (2, "h:a", "q", "h:b", True), (3, "z:z", "q", "y:a", True), (3, "z:z", "q", "y:a", False)], "dataset_id int, s string, p string, o string, o_is_uri boolean")
    assert discovery.lookup_entity("y:a", triples, catalog).count() == 3
    assert discovery.lookup_entity("z:z", triples, catalog).count() == 2
    nodes = lattice.bottom_up(toy_counts)
    edges = lattice.lattice_edges(nodes)
    assert edges.count() == sum(m.count("1") if m.count("1") > 2 else 0 for m in TOY_LATTICE)
    assert '"common": 6' in discovery.lattice_to_json(nodes, edges) and "digraph" in discovery.lattice_to_dot(nodes, edges, ["1", "2", "3", "4"])
    assert [(r["dataset_id"], r["common"]) for r in discovery.most_connected(toy_counts, 0, 2, [1, 2, 3, 4]).collect()] == [(4, 6), (2, 4)]
    assert discovery.maximize_pluralism(toy_counts, 0, 2) == [3, 1]


def test_approximations_are_close(spark):
    occ = spark.range(20_000).select(F.explode(F.when(F.col("id") % 2 == 0, F.array(F.lit(1), F.lit(2))).otherwise(F.array(F.lit(1)))).alias("dataset_id"), F.concat(F.lit("u:"), "id").alias("uri"))
    for estimate in (approx.by_theta(occ, None, [1, 2]), approx.by_sampling(occ, None, [1, 2]), approx.by_inclusion_exclusion(occ, None, 1, 2)):
        assert estimate.first()["estimate"] == pytest.approx(10_000, rel=0.15)


def test_incremental_index_with_singles(spark, toy):
    occ, _, catalog = toy
    bits = masks.with_bits(occ)
    start = elements.build_element_index(occ.where("dataset_id < 3"), catalog, bits=bits, min_datasets=1)
    index, singles = elements.extend_element_index(start, occ.where("dataset_id >= 3"), catalog, bits)
    assert as_dict(index, "element", "mask") == as_dict(elements.build_element_index(occ, catalog), "element", "mask")
    assert singles.count() == 4


def test_prefix_rules(spark):
    row = spark.createDataFrame([("http://h.org/a/b#c",)], "u string").select(prefix_of(F.col("u")).alias("a"), prefix_of(F.col("u"), "host").alias("b"), prefix_of(F.col("u"), "first", width=4).alias("c"), prefix_of(F.col("u"), "regex", "^([a-z]+):").alias("d")).first()
    assert tuple(row) == ("http://h.org/a/b#", "h.org", "http", "http")


# --- Seeds that gather their own masks, dense subtrees, sets of very many datasets.


def random_counts(spark, n, rows, seed):
    rng = random.Random(seed)
    masks_of = {m: rng.randint(1, 9) for m in (sum(1 << i for i in rng.sample(range(n), rng.randint(2, n))) for _ in range(rows))}
    return spark.createDataFrame([(m, m.bit_count(), c) for m, c in masks_of.items()], "mask long, card int, cnt long")


@pytest.mark.parametrize("settings", [{}, {"min_common": 25, "full_levels": 3}, {"max_level": 4}, {"min_common": 40}])
@pytest.mark.parametrize("dense", [0, 16])
def test_bottom_up_ways_agree(spark, monkeypatch, settings, dense):
    dc = random_counts(spark, 10, 60, 5).cache()
    up, full = settings.get("min_common", 1), settings.get("full_levels", 0)
    want = {m: c for m, c in as_dict(lattice.explode_subsets(dc), "mask", "common").items() if (m.bit_count() <= full or c >= up) and m.bit_count() <= settings.get("max_level", 10)}
    monkeypatch.setattr(lattice, "DENSE_BITS", dense)
    assert as_dict(lattice.bottom_up(dc, n=10, **settings), "mask", "common") == want
    monkeypatch.setattr(lattice, "BROADCAST_MASKS", 0)
    monkeypatch.setattr(lattice, "MOST_IN_SEED", 12)
    assert as_dict(lattice.bottom_up(dc, n=10, **settings), "mask", "common") == want


def test_sets_of_an_object_in_very_many_datasets(spark):
    wide = spark.createDataFrame([(list(range(2000)), 1), ([1, 5, 9], 2)], "mask array<int>, cnt long")
    assert lattice.id_subsets(wide, 2).count() == math.comb(2000, 2)
    with pytest.raises(ValueError):
        lattice.id_subsets(wide, 3)
    assert as_dict(lattice.id_subsets(wide.where("size(mask) < 10"), 3), "ids", "common") == {"1,5,9": 2}
