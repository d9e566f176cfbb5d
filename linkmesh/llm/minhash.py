"""Near-duplicate documents by bottom-k sketches, verified on full shingle sets.

1. Each text becomes its set of distinct word shingles, hashed by one function. Texts with
   equal sets form a class (a 128-bit digest of the set); only classes go on, so exact
   copies never meet one by one.
2. A class keeps its k smallest hashes. An inverted list holds the classes that retain a
   value. Two sets at the threshold share at least m retained values, so it is enough to
   list each class under the (kept - m + 1) rarest of its values: two such classes still
   meet, while values that many texts share (licence lines, common passages) list nobody
   who has enough values of their own. Values that one class alone retains list nobody.
3. First, all classes of a list are compared with the list's smallest one. The sketches of
   a pair estimate the similarity of their union sketch; pairs far below the threshold that
   share fewer than m retained values go, the others are verified on their full sets.
   Verified links give components.
4. Lists of three or more whose members still lie in several components are compared in
   blocks. The values of a passage that many texts share give as many lists of much the same
   members; lists with the same smallest class are united to one crowd unless that makes more
   pairs than they had together. The members outside the crowd's largest component visit all
   its members, so a crowd of near copies that are linked already costs one look at each. A block of members and a block of
   visitors are one task, their size grows with the square root of the pairs up to
   ``MOST_IN_BLOCK``, which bounds how often a row is sent. Only pairs across components
   count, sets of up to 1024 shingles are decided on the spot, and a block gives back only
   links that join two components. So every pair of a common list that can still change a
   component is looked at, by one rule at all sizes, and no step emits all pairs of a group.

Bounds for k = 64 and a similarity of 0.75: sets of up to 42 shingles are compared without
loss; beyond, a pair at the very threshold is missed if fewer than 32 of the 64 smallest
values of its union are shared (probability under 1e-5) or if the estimate falls below
0.55 (about 3e-4 at exactly 0.75, falling fast above).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.llm import tokens
from linkmesh.llm.common import table
from linkmesh.operators.components import connected_components
from linkmesh.shipping import ship
from linkmesh.staging import Stage

K = 64
WIDTH = 5
THRESHOLD = 75
ESTIMATE = 0.55
#: Members, or visitors, of a block: at least, and at most.
BLOCK = 512
MOST_IN_BLOCK = 4096
#: Rows that are compared with each other at a time inside a block.
TILE = 512
#: Hashes of a set that go to the comparison in blocks; sets up to this size are decided there.
WHOLE = 1024
#: Ids up to this number are sent to all executors as a filter; beyond, a shuffled join.
BROADCAST_IDS = 1_000_000


def _sets(batch: pa.RecordBatch, width: int) -> Iterator[tuple[int, np.ndarray]]:
    """(row, sorted distinct shingle hashes) of column 1."""
    for part in tokens.slices(batch.column(1)):
        w = tokens.words(part)
        for i in range(len(part.bounds) - 1):
            own = w.hash[w.first[i] : w.first[i + 1]]
            yield part.row + i, np.unique(tokens.shingle_hashes(own, width))


def sketches(docs: DataFrame, width: int = WIDTH, k: int = K) -> DataFrame:
    """(id, of, n, key, sketch) of documents (id, text, of); key is null for an empty set, ``of`` is passed on."""
    ship(docs.sparkSession)
    kind = docs.schema["id"].dataType.simpleString()

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, key, kept = [], [], []
            for _, values in _sets(batch, width):
                n.append(len(values))
                key.append(hashlib.blake2b(values.tobytes(), digest_size=16).digest() if len(values) else None)
                kept.append(values[:k].tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(n, pa.int64()), pa.array(key, pa.binary()), pa.array(kept, pa.binary())], names=["id", "of", "n", "key", "sketch"])

    return docs.select("id", "text", "of").mapInArrow(tokens.lean(scan), f"id {kind}, of long, n long, key binary, sketch binary")


def full_sets(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(key, full) of documents (key, text): the whole set, as bytes of sorted hashes."""
    ship(docs.sparkSession)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([v.tobytes() for _, v in _sets(part, width)], pa.binary())], names=["key", "full"])

    return docs.mapInArrow(tokens.lean(scan), "key binary, full binary")


def _shared(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two sorted arrays without repeats."""
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    return int((b[at] == a).sum()) if len(a) and len(b) else 0


def union_estimate(a: np.ndarray, b: np.ndarray, na: int, nb: int, k: int = K) -> float:
    """Similarity in the union's bottom-k sketch; exact if both sketches are whole sets."""
    both = np.union1d(a, b)
    if na > k or nb > k:
        both = both[:k]
    if not len(both):
        return 0.0
    edge = both[-1]
    return _shared(a[a <= edge], b[b <= edge]) / len(both)


def _need(n: int | np.ndarray, k: int, percent: int) -> np.ndarray:
    """Retained values that a set of n shingles shares with every set it is linked with."""
    return np.where(np.asarray(n) > 42, k // 2, -(-percent * np.asarray(n) // 100))


def _may_link(a: np.ndarray, b: np.ndarray, na: int, nb: int, k: int, percent: int, estimate: float) -> bool:
    if 100 * min(na, nb) < percent * max(na, nb):
        return False
    if max(na, nb) <= k:
        return union_estimate(a, b, na, nb, k) >= percent / 100
    # Nothing that a block would look at is left out.
    return _shared(a, b) >= _need(max(na, nb), k, percent) or union_estimate(a, b, na, nb, k) >= estimate


def _estimated(pairs: DataFrame, k: int, percent: int, estimate: float) -> DataFrame:
    """Of (a, b, sa, sb, na, nb), the pairs (a, b) whose estimate is high enough."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b, sa, sb, na, nb = (batch.column(i).to_pylist() for i in range(6))
            keep = [_may_link(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64), p, q, k, percent, estimate) for x, y, p, q in zip(sa, sb, na, nb)]
            yield pa.RecordBatch.from_arrays([c.filter(pa.array(keep, pa.bool_())) for c in (batch.column(0), batch.column(1))], names=["a", "b"])

    return pairs.select("a", "b", "sa", "sb", "na", "nb").mapInArrow(tokens.lean(scan), "a binary, b binary")


def _verified(pairs: DataFrame, percent: int) -> DataFrame:
    """Of (a, b, fa, fb), the pairs (a, b) that reach the threshold on their full sets."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3)):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = _shared(x, y)
                keep.append(100 * both >= percent * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([c.filter(pa.array(keep, pa.bool_())) for c in (batch.column(0), batch.column(1))], names=["a", "b"])

    return pairs.select("a", "b", "fa", "fb").mapInArrow(tokens.lean(scan), "a binary, b binary")


def _shared_counts(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of each left set with each right one."""
    both = left + right
    owner = np.repeat(np.arange(len(both)), [len(x) for x in both])
    _, code, count = np.unique(np.concatenate(both), return_inverse=True, return_counts=True)
    used = count[code] > 1
    owner, code = owner[used], np.unique(code[used], return_inverse=True)[1]
    order = np.argsort(code, kind="stable")
    owner, code = owner[order], code[order]
    out = np.zeros((len(left), len(right)), np.float32)
    width = int(code[-1]) + 1 if len(code) else 0
    for low in range(0, width, 2048):
        here = slice(*np.searchsorted(code, [low, low + 2048]))
        grid = np.zeros((len(both), min(2048, width - low)), np.float32)
        grid[owner[here], code[here] - low] = 1
        out += grid[: len(left)] @ grid[len(left) :].T
    return out


def _across(group: pa.Table, k: int, percent: int) -> pa.Table:
    """Links between different components of a block of visitors (side 1) and a block of members (side 0).

    Pairs whose sets are whole here are decided here, and only links that still join two
    components are given (exact). Of larger sets the pair is given for verification if the
    similarity of their ``WHOLE`` smallest hashes is near the threshold.
    """
    keys, n, side = group.column("key").to_pylist(), group.column("n").to_numpy(), group.column("side").to_numpy()
    sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in group.column("part")]
    _, label = np.unique(np.array([c.hex() for c in group.column("comp").to_pylist()]), return_inverse=True)
    need = _need(n, k, percent)
    root = np.arange(int(label.max()) + 1)

    def find(c: int) -> int:
        while root[c] != c:
            root[c] = root[root[c]]
            c = int(root[c])
        return c

    out: list[tuple[bytes, bytes, bool]] = []

    def tile(xs: np.ndarray, ys: np.ndarray) -> None:
        tops = np.array([find(c) for c in range(len(root))])[label]
        ok = tops[xs][:, None] != tops[ys][None, :]
        ok &= 100 * np.minimum(n[xs][:, None], n[ys][None, :]) >= percent * np.maximum(n[xs][:, None], n[ys][None, :])
        if not ok.any():
            return
        ok &= _shared_counts([sets[i][:k] for i in xs], [sets[i][:k] for i in ys]) >= np.maximum(need[xs][:, None], need[ys][None, :])
        at, to = np.nonzero(ok)
        x, y = xs[at], ys[to]
        whole = np.maximum(n[x], n[y]) <= WHOLE
        if len(x) > 20_000:
            # All whole sets of the tile at once; those that are not linked go.
            some_x, some_y = np.unique(x[whole]), np.unique(y[whole])
            if len(some_x):
                both = _shared_counts([sets[i] for i in some_x], [sets[i] for i in some_y])[np.searchsorted(some_x, x) % len(some_x), np.searchsorted(some_y, y) % len(some_y)]
                linked = ~whole | (100 * both >= percent * (n[x] + n[y] - both))
                x, y, whole = x[linked], y[linked], whole[linked]
        order = np.argsort(~whole, kind="stable")
        for i, j, w in zip(x[order].tolist(), y[order].tolist(), whole[order].tolist()):
            p, q = find(int(label[i])), find(int(label[j]))
            if p == q:
                continue
            if w:
                both = _shared(sets[i], sets[j])
                if 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                    root[p] = q
                    out.append((keys[i], keys[j], True))
            elif 100 * union_estimate(sets[i], sets[j], int(n[i]), int(n[j]), WHOLE) >= percent - 5:
                out.append((keys[i], keys[j], False))

    visitors, members = np.flatnonzero(side == 1), np.flatnonzero(side == 0)
    for i in range(0, len(visitors), TILE):
        for j in range(0, len(members), TILE):
            tile(visitors[i : i + TILE], members[j : j + TILE])
    return pa.table({"a": pa.array([min(o[:2]) for o in out], pa.binary()), "b": pa.array([max(o[:2]) for o in out], pa.binary()), "exact": pa.array([o[2] for o in out], pa.bool_())})


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = THRESHOLD, k: int = K, estimate: float = ESTIMATE) -> DataFrame:
    """Per row of ``docs``: id, n_shingles, component_id, kept.

    Two texts are linked if 100 * shared >= percent * united shingles; component_id is the
    smallest id reachable. Null and blank texts have no shingles and link with nothing;
    each such row is its own component. Rows that repeat an id are linked like others and
    all share the smallest id of their component; rows with a null id are linked like others
    and get the smallest id of their component, null if it has none.
    """
    spark = docs.sparkSession
    stage = Stage(spark, "minhash")
    text = docs[text_col].cast("string")
    source = docs.select(docs[id_col].alias("id"), text.alias("text"), F.xxhash64(text).alias("of"))
    base = stage.put(sketches(source, width, k), "sketches")
    # The row that lends its text to the class: ids may be null or repeated, so the text's hash belongs to it.
    lender = F.min(F.struct(F.col("id").isNull().alias("last"), "id", "of"))
    classes = base.where("key is not null").groupBy("key").agg(lender.alias("lender"), F.first("n").alias("n"), F.first("sketch").alias("sketch"))
    classes = classes.select("key", F.col("lender.id").alias("id"), F.col("lender.of").alias("of"), "n", "sketch")
    classes = stage.put(classes, "classes")

    # Inverted lists under the rarest retained values.
    def spell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 2000):
                part = batch.slice(at, 2000)
                sizes = pa.array([len(x.as_buffer()) // 8 for x in part.column(1)])
                values = np.frombuffer(b"".join(x.as_buffer() for x in part.column(1)), np.int64)
                index = pa.array(np.repeat(np.arange(part.num_rows), sizes.to_numpy()))
                yield pa.RecordBatch.from_arrays([part.column(0).take(index), part.column(2).take(index), pa.array(values)], names=["key", "n", "v"])

    held = classes.select("key", "sketch", "n").mapInArrow(tokens.lean(spell), "key binary, n long, v long")
    common = stage.put(held.groupBy("v").agg(F.count("*").alias("df")).where("df > 1"), "common")
    found = held.join(common, "v").groupBy("key", "n").agg(F.array_sort(F.collect_list(F.struct("df", "v"))).alias("vs"))
    need = F.when(F.col("n") > 42, F.lit(k // 2)).otherwise(F.ceil(F.col("n") * percent / 100))
    own = F.least(F.col("n"), F.lit(k)) - F.size("vs")
    listed = F.greatest((F.least(F.col("n"), F.lit(k)) - need + 1 - own).cast("int"), F.lit(0))
    lists = stage.put(found.select("key", F.explode(F.slice("vs", 1, listed)).alias("x")).select(F.col("x.v").alias("v"), "key"), "lists")
    stage.drop(common)
    members = lists.groupBy("v").agg(F.min("key").alias("head"), F.count("*").alias("size"))
    heads = stage.put(members.where("size > 1"), "heads")
    pairs = lists.join(heads, "v").where("key != head").select(F.col("head").alias("a"), F.col("key").alias("b")).distinct()

    light = classes.select("key", "n", "sketch")
    touched = stage.put(lists.join(heads.select("v"), "v", "left_semi").select("key").distinct(), "touched")
    few = touched.count() <= BROADCAST_IDS
    lent = touched.join(classes.select("key", "id", "of"), "key").select("key", F.col("id").alias("lender"), F.col("of").alias("lent"))
    lent = F.broadcast(stage.put(lent, "lent")) if few else lent
    chosen = source.join(lent, (F.col("of") == F.col("lent")) & F.col("id").eqNullSafe(F.col("lender"))).select("key", "text")

    # Two texts may share their hash: the digest of what is read decides.
    def of_set(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = [hashlib.blake2b(x.as_buffer(), digest_size=16).digest() == key.as_py() for key, x in zip(batch.column(0), batch.column(1))]
            yield batch.filter(pa.array(keep, pa.bool_()))

    sets = full_sets(chosen, width).mapInArrow(tokens.lean(of_set), "key binary, full binary")
    sets = stage.put(sets.groupBy("key").agg(F.first("full").alias("full")), "sets")

    def links(candidates: DataFrame) -> DataFrame:
        left = sets.select(F.col("key").alias("a"), F.col("full").alias("fa"))
        right = sets.select(F.col("key").alias("b"), F.col("full").alias("fb"))
        return _verified(candidates.join(left, "a").join(right, "b"), percent)

    left = light.select(F.col("key").alias("a"), F.col("n").alias("na"), F.col("sketch").alias("sa"))
    right = light.select(F.col("key").alias("b"), F.col("n").alias("nb"), F.col("sketch").alias("sb"))
    pairs = stage.put(pairs, "pairs")
    first = stage.put(_estimated(pairs.join(left, "a").join(right, "b"), k, percent, estimate), "first")
    edges = stage.put(links(first), "edges")
    comps = connected_components(edges, "a", "b", stage)

    # Lists that still hold several components; those of two classes met in full above.
    listed = lists.join(heads.select("v", "head"), "v").join(comps, F.col("key") == F.col("node"), "left").select("v", "head", "key", F.coalesce("label", "key").alias("comp"))
    listed = stage.put(listed, "listed")
    held = listed.groupBy("v", "comp").agg(F.count("*").alias("n"), F.first("head").alias("head"))
    looks = F.col("size") * (F.col("size") - F.col("most"))
    open_lists = held.groupBy("v").agg(F.first("head").alias("head"), F.sum("n").alias("size"), F.max("n").alias("most"), F.count("*").alias("comps")).where("comps > 1 and size > 2")
    open_lists = stage.put(open_lists.select("v", "head", looks.alias("looks")), "open-lists")
    # Lists under values of one passage have one head and much the same members: they meet once, where that costs no more.
    held = listed.join(open_lists.select("v"), "v", "left_semi").select("head", "key", "comp").distinct().groupBy("head", "comp").agg(F.count("*").alias("n"))
    united = held.groupBy("head").agg(F.sum("n").alias("size"), F.max("n").alias("most")).select("head", looks.alias("united"))
    united = open_lists.groupBy("head").agg(F.sum("looks").alias("looks")).join(united, "head").where("united <= looks").select(F.col("head").alias("one"))
    crowd = F.when(F.col("one").isNull(), F.col("v")).otherwise(F.xxhash64("one"))
    crowds = stage.put(open_lists.join(united, F.col("head") == F.col("one"), "left").select("v", crowd.alias("g")), "crowds")
    listed = stage.put(listed.join(crowds, "v").select("g", "key", "comp").distinct(), "crowded")
    # Who is not in a crowd's largest component visits all members.
    held = listed.groupBy("g", "comp").agg(F.count("*").alias("n"))
    open_crowds = held.groupBy("g").agg(F.sum("n").alias("size"), F.max(F.struct("n", "comp")).alias("main"))
    visitors = F.col("size") - F.col("main.n")
    block = F.least(F.greatest(F.ceil(F.sqrt(F.col("size") * visitors) / 8), F.lit(BLOCK)), F.lit(max(BLOCK, MOST_IN_BLOCK)))
    open_crowds = open_crowds.select("g", F.col("main.comp").alias("main"), F.ceil(F.col("size") / block).cast("int").alias("n_members"), F.ceil(visitors / block).cast("int").alias("n_visitors"))
    rest = stage.put(listed.join(stage.put(open_crowds, "open"), "g"), "rest")
    rest = rest.join(sets.select("key", (F.length("full") / 8).cast("long").alias("n"), F.substring("full", 1, 8 * WHOLE).alias("part")), "key")
    own = lambda blocks: F.pmod(F.xxhash64("key"), F.col(blocks)).cast("int")
    member = F.transform(F.sequence(F.lit(0), F.col("n_visitors") - 1), lambda j: F.struct(own("n_members").alias("i"), j.alias("j"), F.lit(0).alias("side")))
    visit = F.transform(F.sequence(F.lit(0), F.col("n_members") - 1), lambda i: F.struct(i.alias("i"), own("n_visitors").alias("j"), F.lit(1).alias("side")))
    rest = rest.withColumn("deal", F.explode(F.when(F.col("comp") == F.col("main"), member).otherwise(F.concat(member, visit))))
    rest = rest.select("g", "deal.*", "key", "comp", "n", "part")
    more = rest.groupBy("g", "i", "j").applyInArrow(lambda t: _across(t, k, percent), "a binary, b binary, exact boolean")
    more = stage.put(more, "more")
    doubtful = more.where("not exact").select("a", "b").distinct().join(first, ["a", "b"], "left_anti")
    extra = stage.put(links(doubtful).unionAll(more.where("exact").select("a", "b")), "extra")
    if extra.count():
        comps = connected_components(edges.unionAll(extra), "a", "b", stage)

    joined = classes.select("key", "id").join(comps, classes.key == comps.node, "left").select("key", "id", F.coalesce("label", "key").alias("label"))
    joined = stage.put(joined, "joined")
    lowest = stage.put(joined.groupBy("label").agg(F.min("id").alias("component_id")), "lowest")
    named = stage.put(joined.join(lowest, "label").select("key", "component_id"), "named")
    out = base.select("id", "n", "key").join(named, "key", "left")
    component = F.when(F.col("key").isNull(), F.col("id")).otherwise(F.col("component_id"))
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(False)).alias("kept"))


def op1_minhash(spark, sf_dir: str) -> DataFrame:
    """Near-duplicate components of all ``documents``."""
    return near_duplicates(table(spark, sf_dir, "documents"))
