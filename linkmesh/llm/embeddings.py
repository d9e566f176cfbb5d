"""Near-duplicate vectors: spherical k-means cells, blocked cosines within them.

Equal vectors form one class and are counted, not compared. A spherical k-means, fitted on
a bounded sample (the ``SAMPLE`` classes with the smallest digests), deals classes to cells
by their nearest centre. A vector near the border of its cell also visits the neighbours:
it visits cell c if it lies within the reach of the plane that separates c from its home.
The reach is half the largest distance of a linked pair (0.2236 at cosine 0.9): the parts of
a pair's difference on the two sides of that plane add up to at most twice the reach, so one
side visits the other and no pair is lost, whatever the directions of the differences.

Cells of more than ``SPLIT`` members are split into up to 128 parts by a second k-means,
fitted in one task on a bounded sample of the cell. A member enters other parts of its cell
by the same rule; a visitor enters all parts within twice the reach, so that it surely meets
a linked member at home there. So there are at most 131,072 final cells, whose centres (64 MB
in 64 dimensions) are all that is sent around.

Cells are put together to bins of at most ``BLOCK`` members, neighbours first; a larger cell
is dealt to several bins by hash. A pair of bins is one task, and a vector goes once to each
bin that it visits or is visited from, however many cells of that bin it visits: it is sent
as often as there are bins, not cells. In the task every cell's members are compared with
its visitors. A single-precision product finds candidates: it runs over the first axes of the
sample's principal basis and one more that holds the length of the rest, which can only
overstate a cosine, and double precision decides. A task gives back sums of links and a
spanning forest of its links, never the pairs. A pair that two cells could find counts in
one of them.

Vectors that are null, empty, zero or hold null or non-finite components link with nothing;
vectors of different length never link.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.llm.common import table
from linkmesh.operators.components import connected_components
from linkmesh.llm import tokens
from linkmesh.shipping import ship
from linkmesh.staging import Stage

THRESHOLD = 0.9
SAMPLE = 20_000
MOST_CELLS = 1024
#: Members of a bin, at most; a task holds two bins.
BLOCK = 1 << 18
#: Bins are not made smaller than this; beyond, there are at least three, so that cores have work.
LEAST_BIN = 4096
#: Members and visitors of a cell that are compared at a time.
TILE = (512, 8192)
#: Cells with more members are split into parts, by centres fitted on about PART_SAMPLE of them.
SPLIT = 16_384
PART_SAMPLE = 8_192
MOST_PARTS = 128


def _classes(rows: DataFrame) -> DataFrame:
    """(id, key, vec, dim): digest and bytes (as stored, float32 or float64) of each valid vector, else nulls."""
    kind = rows.schema["id"].dataType.simpleString()
    stored = _stored(rows.schema["vec"].dataType)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, vecs, dims = [], [], []
            for x in batch.column(1):
                v = None
                if x.is_valid and len(x.values) and not x.values.null_count:
                    v = x.values.to_numpy(zero_copy_only=False).astype(stored) + stored(0)
                    if not (np.isfinite(v).all() and v.any()):
                        v = None
                data = None if v is None else v.tobytes()
                keys.append(None if v is None else hashlib.blake2b(data, digest_size=16).digest())
                vecs.append(data)
                dims.append(None if v is None else len(v))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.binary()), pa.array(vecs, pa.binary()), pa.array(dims, pa.int32())], names=["id", "key", "vec", "dim"])

    return rows.mapInArrow(tokens.lean(scan), f"id {kind}, key binary, vec binary, dim int")


def _stored(kind) -> type:
    """NumPy type of an array column's components."""
    return np.float32 if kind.elementType.simpleString() == "float" else np.float64


def unit(v: np.ndarray) -> np.ndarray:
    """Rows in double precision scaled to length 1; the largest component first, so that nothing overflows."""
    v = v.astype(np.float64)
    v = v / np.abs(v).max(axis=1, keepdims=True)
    return v / np.sqrt((v * v).sum(axis=1, keepdims=True))


def fit_centres(sample: np.ndarray, cells: int, rounds: int = 6) -> np.ndarray:
    """Spherical k-means of unit vectors, from evenly spaced starts; empty cells stay put."""
    centres = sample[np.linspace(0, len(sample) - 1, cells).astype(int)].copy()
    for _ in range(rounds):
        home = np.concatenate([(part @ centres.T).argmax(axis=1) for part in np.array_split(sample, max(1, len(sample) // 4096))])
        sums = np.zeros_like(centres)
        np.add.at(sums, home, sample)
        size = np.sqrt((sums * sums).sum(axis=1))
        full = size > 1e-12
        centres[full] = sums[full] / size[full, None]
    return centres


class Centres(NamedTuple):
    """Centres of the cells of one vector length, and of the parts of large cells; principal axes of the sample, as columns."""

    top: np.ndarray
    parts: dict[int, np.ndarray]
    axes: np.ndarray


class Bins(NamedTuple):
    """First bin and number of bins of each cell, and for each cell and bin whether a member visits or is visited from there."""

    first: np.ndarray
    count: np.ndarray
    met: np.ndarray


def _within(x: np.ndarray, centres: np.ndarray, reach: float | np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Home of each row, and (row, cell) for the home and all cells whose border is within reach."""
    near = x @ centres.T
    home = near.argmax(axis=1)
    apart = np.sqrt(np.maximum(2 - 2 * centres @ centres.T, 1e-12))[home] if len(x) > len(centres) else np.sqrt(np.maximum(2 - 2 * centres[home] @ centres.T, 1e-12))
    # The small addition outweighs rounding, so that a pair just at the threshold stays.
    row, cell = np.nonzero(near[np.arange(len(x)), home][:, None] - near <= np.reshape(reach, (-1, 1)) * apart + 1e-9)
    return home, row, cell


def _deal(x: np.ndarray, dim: int, centres: Centres, reach: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Home id of each unit vector, and (row, id) of all cells, or parts of cells, that it enters."""
    top_home, row, cell = _within(x, centres.top, reach)
    base = dim << 40
    home = base | top_home.astype(np.int64) << 20
    whole = ~np.isin(cell, list(centres.parts))
    rows, ids = [row[whole]], [base | cell[whole].astype(np.int64) << 20]
    for k in np.unique(cell[~whole]):
        here = row[cell == k]
        own = top_home[here] == k
        best, at, part = _within(x[here], centres.parts[int(k)], np.where(own, reach, 2 * reach))
        rows.append(here[at])
        ids.append(base | int(k) << 20 | part.astype(np.int64))
        home[here[own]] |= best[own]
    rows, ids = np.concatenate(rows), np.concatenate(ids)
    order = np.lexsort((ids, rows))
    return home, rows[order], ids[order]


def _units(vec: pa.Array, stored: type) -> np.ndarray:
    return unit(np.frombuffer(b"".join(v.as_buffer() for v in vec), stored).reshape(len(vec), -1))


def _by_length(batch: pa.RecordBatch, dims: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
    """(length, rows) of a batch, some rows at a time."""
    sizes = dims.to_numpy()
    for dim in np.unique(sizes):
        of_dim = np.flatnonzero(sizes == dim)
        yield from ((int(dim), some) for some in np.array_split(of_dim, max(1, len(of_dim) // 2000)))


def _travelled(classes: DataFrame, centres: dict[int, Centres], reach: float, stored: type) -> DataFrame:
    """(dim, home, cell, n): how many members of each cell (parts put together) visit which cell."""
    sent = classes.sparkSession.sparkContext.broadcast(centres)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for dim, some in _by_length(batch, batch.column(1)):
                home, at, cell = _deal(_units(batch.column(0).take(pa.array(some)), stored), dim, sent.value[dim], reach)
                home, cell = home >> 20 & 0xFFFFF, cell >> 20 & 0xFFFFF
                code = np.unique(at << 20 | cell)  # a cell's parts count as one
                code, n = np.unique(home[code >> 20] << 20 | code & 0xFFFFF, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(code), dim, np.int32)), pa.array((code >> 20).astype(np.int32)), pa.array((code & 0xFFFFF).astype(np.int32)), pa.array(n)], names=["dim", "home", "cell", "n"])

    return classes.select("vec", "dim").mapInArrow(tokens.lean(scan), "dim int, home int, cell int, n long").groupBy("dim", "home", "cell").agg(F.sum("n").alias("n"))


def _binned(travelled: pa.Table, centres: dict[int, Centres]) -> dict[int, Bins]:
    """Bins of the cells of each vector length, numbered throughout."""
    dims, homes, cells, ns = (travelled.column(c).to_numpy() for c in ("dim", "home", "cell", "n"))
    out, start = {}, 0
    for dim in np.unique(dims):
        home, cell, n = (x[dims == dim] for x in (homes, cells, ns))
        of, k = centres[int(dim)], len(centres[int(dim)].top)
        members = np.zeros(k, np.int64)
        members[home[home == cell]] = n[home == cell]
        most = max(1, min(BLOCK, max(LEAST_BIN, -(-int(members.sum()) // 3))))
        first, count, room = np.zeros(k, np.int64), np.ones(k, np.int64), 0
        end = start
        for c in np.argsort(of.top @ of.axes[:, 0], kind="stable").tolist():
            if members[c] > most:
                first[c], count[c], room = end, -(-members[c] // most), 0
                end += int(count[c])
                continue
            if members[c] > room:
                end, room = end + 1, most
            room -= members[c]
            first[c] = max(end - 1, start)
        # A cell that is empty may stand before the first bin.
        end = max(end, int((first + count).max()))
        met = np.zeros((k, end - start), bool)
        for x, y in ((home, cell), (cell, home)):
            for some in range(int(count.max())):
                here = count[y] > some
                met[x[here], first[y[here]] + some - start] = True
        out[int(dim)] = Bins(first, count, met)
        start = end
    return out


def _placed(classes: DataFrame, centres: dict[int, Centres], bins: dict[int, Bins], reach: float, stored: type) -> DataFrame:
    """(i, j, bin, dim, key, copies, vec): a row for each pair of bins in which a class is needed."""
    sent = classes.sparkSession.sparkContext.broadcast((centres, bins))

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        centres, bins = sent.value
        for batch in batches:
            for dim, some in _by_length(batch, batch.column(3)):
                key, copies, vec = (batch.column(i).take(pa.array(some)) for i in range(3))
                of = bins[dim]
                home = (_units(vec, stored) @ centres[dim].top.T).argmax(axis=1)
                draw = np.array([int.from_bytes(k.as_py()[:6], "little") for k in key], np.int64)
                own = of.first[home] + draw % of.count[home]
                low = int(of.first.min())
                goes = of.met[home]
                goes[np.arange(len(home)), own - low] = True
                at, to = np.nonzero(goes)
                to, own, index = to + low, own[at], pa.array(at)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.minimum(own, to).astype(np.int32)), pa.array(np.maximum(own, to).astype(np.int32)), pa.array(own.astype(np.int32)), pa.array(np.full(len(at), dim, np.int32)), key.take(index), copies.take(index), vec.take(index)],
                    names=["i", "j", "bin", "dim", "key", "copies", "vec"],
                )

    return classes.select("key", "copies", "vec", "dim").mapInArrow(tokens.lean(scan), "i int, j int, bin int, dim int, key binary, copies long, vec binary")


def _parts_of_cells(classes: DataFrame, dim: int, top: np.ndarray, stage: Stage, stored: type) -> dict[int, np.ndarray]:
    """Centres of the parts of cells with more than ``SPLIT`` members, each fitted by one task on a bounded sample."""
    sent = classes.sparkSession.sparkContext.broadcast(top)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 2000):
                some = batch.slice(at, 2000)
                x = unit(np.frombuffer(b"".join(some.column(1).to_pylist()), stored).reshape(some.num_rows, -1))
                yield pa.RecordBatch.from_arrays([some.column(0), pa.array((x @ sent.value.T).argmax(axis=1).astype(np.int32))], names=["key", "cell"])

    rows = classes.where(F.col("dim") == dim)
    homes = stage.put(rows.select("key", "vec").mapInArrow(tokens.lean(scan), "key binary, cell int"), "homes")
    large = stage.put(homes.groupBy("cell").agg(F.count("*").alias("n")).where(F.col("n") > SPLIT), "large")
    if not large.count():
        return {}
    # Keys are digests: their hash is a fair draw of about PART_SAMPLE members of each large cell.
    drawn = homes.join(large, "cell").where(F.pmod(F.xxhash64("key"), F.greatest(F.floor(F.col("n") / PART_SAMPLE), F.lit(1))) == 0)

    def one(group: pa.Table) -> pa.Table:
        group = group.sort_by("key")
        x = unit(np.frombuffer(b"".join(group.column("vec").to_pylist()), stored).reshape(group.num_rows, -1))
        cells = min(MOST_PARTS, len(x), int(np.ceil(group.column("n")[0].as_py() / SPLIT)) * 2)
        return pa.table({"cell": group.column("cell").slice(0, 1), "centres": pa.array([fit_centres(x, cells).tobytes()], pa.binary())})

    fitted = drawn.join(rows.select("key", "vec"), "key").select("cell", "n", "key", "vec").groupBy("cell").applyInArrow(one, "cell int, centres binary")
    return {r["cell"]: np.frombuffer(r["centres"]).reshape(-1, dim) for r in fitted.collect()}


class _Forest:
    """Labels of linked rows, from links given a bounded number at a time."""

    def __init__(self, n: int):
        self.label, self.held, self.size = np.arange(n), [], 0

    def add(self, a: np.ndarray, b: np.ndarray) -> None:
        p, q = self.label[a], self.label[b]
        self.held.append(np.stack([p, q])[:, p != q])
        self.size += self.held[-1].shape[1]
        if self.size > 1 << 20:
            self.settle()

    def settle(self) -> np.ndarray:
        p, q = (self.label[x] for x in np.concatenate([np.zeros((2, 0), np.int64), *self.held], axis=1))
        while len(p):
            np.minimum.at(self.label, np.maximum(p, q), np.minimum(p, q))
            while not (self.label[self.label] == self.label).all():
                self.label = self.label[self.label]
            p, q = self.label[p], self.label[q]
            p, q = p[p != q], q[p != q]
        self.held, self.size = [], 0
        return self.label


def _bounds(x: np.ndarray, axes: np.ndarray) -> np.ndarray:
    """Shorter rows whose products are no smaller than those of the unit vectors ``x``, but for rounding."""
    dim = x.shape[1]
    turned = x @ axes
    few = dim if dim <= 16 else -(-3 * dim // 8)
    rest = np.sqrt((turned[:, few:] ** 2).sum(axis=1, keepdims=True))
    return np.concatenate([turned[:, :few], rest], axis=1).astype(np.float32)


def _compare(group: pa.Table, threshold: float, stored: type, centres: dict[int, Centres], reach: float) -> pa.Table:
    """Link sums (key, null, links) and forest edges (key, other, 0) of one pair of bins."""
    n, dim, other = group.num_rows, group.column("dim")[0].as_py(), group.column("j")[0].as_py()
    bin_of, copies = group.column("bin").to_numpy(), group.column("copies").to_numpy()
    raw = np.concatenate([np.frombuffer(b"".join(v.as_buffer() for v in part), stored) for part in group.column("vec").chunks]).reshape(n, -1)
    parts = [slice(at, at + 2048) for at in range(0, n, 2048)]
    homes = np.concatenate([_deal(unit(raw[p]), dim, centres[dim], 0.0)[0] for p in parts])
    cells, home = np.unique(homes, return_inverse=True)
    # Who visits which of the cells that have members here, as bits.
    visits = np.zeros((n, -(-len(cells) // 8)), np.uint8)
    bound = []
    for p in parts:
        x = unit(raw[p])
        bound.append(_bounds(x, centres[dim].axes))
        _, at, cell = _deal(x, dim, centres[dim], reach)
        column = np.minimum(np.searchsorted(cells, cell), len(cells) - 1)
        here = cells[column] == cell
        grid = np.zeros((len(x), 8 * visits.shape[1]), bool)
        grid[at[here], column[here]] = True
        visits[p] = np.packbits(grid, axis=1)
    bound = np.concatenate(bound)
    links, trees = np.zeros(n), _Forest(n)

    def tile(m: np.ndarray, v: np.ndarray, c: int, again: bool) -> None:
        a, b = np.nonzero(bound[m] @ bound[v].T >= threshold - 1e-4)
        if len(a) > len(m) * len(v) // 50:
            a, b = np.nonzero(unit(raw[m]) @ unit(raw[v]).T >= threshold)
            sure = True
        else:
            sure = False
        a, b = m[a], v[b]
        # Members meet twice, once on either side (in one bin), or in either direction (in two).
        # A guest counts where it is found unless the member visits the guest's home as well and that cell comes first.
        guest = home[b] != c
        twice = guest & (home[b] < c) & (visits[a, home[b] >> 3] >> (7 - (home[b] & 7)).astype(np.uint8) & 1).astype(bool)
        keep = ~twice & (guest | (~again if single is None else a < b))
        a, b = a[keep], b[keep]
        if not sure:
            near = np.zeros(len(a), bool)
            for at in range(0, len(a), 1 << 16):
                part = slice(at, at + (1 << 16))
                near[part] = (unit(raw[a[part]]) * unit(raw[b[part]])).sum(axis=1) >= threshold
            a, b = a[near], b[near]
        if len(a):
            links[:] += np.bincount(a, weights=copies[b], minlength=n) + np.bincount(b, weights=copies[a], minlength=n)
            trees.add(a, b)

    second = np.flatnonzero(bin_of == other)
    firsts = np.flatnonzero(bin_of != other)
    single = second if not len(firsts) else None
    for members, visitors, again in [(second, second, np.bool_(False))] if single is not None else [(firsts, second, np.bool_(False)), (second, firsts, np.bool_(True))]:
        members = members[np.argsort(home[members], kind="stable")]
        edges = np.searchsorted(home[members], np.arange(len(cells) + 1))
        for c in np.flatnonzero(np.diff(edges)).tolist():
            own = members[edges[c] : edges[c + 1]]
            guests = visitors[(visits[visitors, c >> 3] >> np.uint8(7 - (c & 7)) & 1).astype(bool)]
            for p in range(0, len(own), TILE[0]):
                for q in range(0, len(guests), TILE[1]):
                    tile(own[p : p + TILE[0]], guests[q : q + TILE[1]], c, again)
    label = trees.settle()
    hit, tied = np.flatnonzero(links > 0), np.flatnonzero(label != np.arange(n))
    key = group.column("key").combine_chunks()
    none = pa.nulls(len(hit), pa.binary())
    return pa.table({"a": pa.concat_arrays([key.take(pa.array(hit)), key.take(pa.array(tied))]), "b": pa.concat_arrays([none, key.take(pa.array(label[tied]))]), "links": pa.array(np.concatenate([links[hit], np.zeros(len(tied))]).astype(np.int64))})


def near_duplicate_vectors(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", threshold: float = THRESHOLD, reach: float | None = None) -> DataFrame:
    """Per row: id, n_links, component_id, kept.

    n_links counts the other rows linked directly, equal vectors included; component_id is
    the smallest id reachable. No pair is lost unless ``reach`` is set below half the largest
    distance of a linked pair, its default. Rows that repeat an id with the same vector count as copies.
    An empty table gives an empty result.
    """
    spark = vectors.sparkSession
    reach = (max(0.0, 2 - 2 * threshold) ** 0.5) / 2 if reach is None else reach
    ship(spark)
    stage = Stage(spark, "vectors")
    rows = _classes(vectors.select(vectors[id_col].alias("id"), vectors[vec_col].alias("vec")))
    base = stage.put(rows.select("id", "key"), "base")
    classes = rows.where("key is not null").groupBy("key").agg(F.count("*").alias("copies"), F.first("vec").alias("vec"), F.first("dim").alias("dim"), F.min("id").alias("id"))
    classes = stage.put(classes, "classes")
    stored = _stored(vectors.schema[vec_col].dataType)
    centres = {}
    for r in classes.groupBy("dim").agg(F.count("*").alias("n")).collect():
        rows = classes.where(F.col("dim") == r["dim"]).orderBy("key").select("vec").limit(SAMPLE).collect()
        sample = unit(np.frombuffer(b"".join(bytes(x["vec"]) for x in rows), stored).reshape(len(rows), -1))
        top = fit_centres(sample, min(MOST_CELLS, len(rows), max(1, int(np.ceil(r["n"] ** 0.5)))))
        centres[r["dim"]] = Centres(top, _parts_of_cells(classes, r["dim"], top, stage, stored), np.linalg.eigh(sample.T @ sample)[1][:, ::-1].copy())
    bins = _binned(_travelled(classes, centres, reach, stored).toArrow(), centres)
    sent = spark.sparkContext.broadcast(centres)
    placed = _placed(classes, centres, bins, reach, stored)
    found = stage.put(placed.groupBy("i", "j").applyInArrow(lambda t: _compare(t, threshold, stored, sent.value, reach), "a binary, b binary, links long"), "found")
    links = found.where("b is null").groupBy(F.col("a").alias("key")).agg(F.sum("links").alias("links"))
    comps = connected_components(found.where("b is not null"), "a", "b", stage)
    named = classes.select("key", "copies", "id").join(links, "key", "left").join(comps, F.col("key") == F.col("node"), "left")
    named = stage.put(named.select("key", "id", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("label", "key").alias("label")), "named")
    lowest = stage.put(named.groupBy("label").agg(F.min("id").alias("component_id")), "lowest")
    named = stage.put(named.join(lowest, "label").select("key", "n_links", "component_id"), "settled")
    out = base.select("id", "key").join(named, "key", "left")
    component = F.when(F.col("key").isNull(), F.col("id")).otherwise(F.col("component_id"))
    return out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(False)).alias("kept"))


def op5_embeddings(spark, sf_dir: str) -> DataFrame:
    """Near-duplicate components of all ``embeddings``."""
    return near_duplicate_vectors(table(spark, sf_dir, "embeddings"))
