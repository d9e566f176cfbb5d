"""Benchmark decontamination by the q-gram lemma and banded alignment.

Texts and items are normalised: letters in lower case, each run of white space one space.
An item of m characters that a text repeats with at most e edits shares at least
m - q + 1 - q * e of its q-grams with the text, on e + 1 neighbouring diagonals. Diagonals
are grouped into bands of 2 (e + 1) that overlap by half, so that one band holds them all.

1. All q-grams of a text are looked up in a table of flags; only stretches dense enough to
   meet the smallest bound of a class of item lengths go on.
2. Their q-grams are looked up exactly, and shared q-grams are counted for each item and
   band. Bands that meet the item's bound are retained.
3. A retained band is verified by an alignment of the whole item inside it; a region counts
   if its distance is within the item's budget of e = floor(rate * m) edits. The budget of
   short items is smaller where the bound would fall below one q-gram; items of fewer than
   q characters are looked for as they are, between word bounds.

The items are a stated query set: they are gathered in blocks of at most ``BLOCK_CHARS``
characters, and each block is sent to all executors and run against all texts. Null and
blank items are ignored; null and empty texts have no regions. Items that repeat are
reported each. Offsets are code points of the text as given, the end is exclusive.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.llm import tokens
from linkmesh.llm.common import table
from linkmesh.shipping import ship

Q = 10
RATE = 0.06
BLOCK_CHARS = 4_000_000
FLAG_BITS = 22
REGIONS = "array<struct<item_id:long,start:int,end:int,distance:int>>"


@functools.lru_cache(maxsize=None)
def _folded() -> np.ndarray:
    """Lower case of the code points below 65536, white space as a space."""
    out = np.arange(1 << 16, dtype=np.uint32)
    for i in range(1 << 16):
        c = chr(i)
        if c.isspace():
            out[i] = 32
        elif len(c.lower()) == 1:
            out[i] = ord(c.lower())
    return out


@functools.lru_cache(maxsize=None)
def _values() -> np.ndarray:
    return tokens.mix((np.arange(1 << 16, dtype=np.uint64) + np.uint64(7)) * np.uint64(0x9E3779B97F4A7C15))


def normalise(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(codes, places): folded code points of UTF-8 text, and where each one was."""
    codes = np.frombuffer(data.decode("utf-8", "replace").encode("utf-32-le", "surrogatepass"), np.uint32)
    codes = np.where(codes < 1 << 16, _folded()[np.minimum(codes, (1 << 16) - 1)], codes)
    space = codes == 32
    keep = ~space
    keep[1:] |= ~space[:-1]
    places = np.flatnonzero(keep)
    return codes[places], places


def grams(codes: np.ndarray, q: int) -> np.ndarray:
    """Hashes of all q-grams."""
    if len(codes) < q:
        return np.zeros(0, np.uint64)
    value = np.where(codes < 1 << 16, _values()[np.minimum(codes, (1 << 16) - 1)], tokens.mix(codes.astype(np.uint64)))
    power, inverse = tokens.powers(len(codes) + 1)
    prefix = np.zeros(len(codes) + 1, np.uint64)
    np.cumsum(value * power[: len(codes)], out=prefix[1:])
    return tokens.mix((prefix[q:] - prefix[:-q]) * inverse[: len(codes) - q + 1])


class Items(NamedTuple):
    """An index of one block of items."""

    ids: np.ndarray
    codes: list[np.ndarray]
    edits: np.ndarray
    bound: np.ndarray
    keys: np.ndarray
    first: np.ndarray
    item: np.ndarray
    place: np.ndarray
    flags: np.ndarray
    classes: list[tuple[int, int]]
    short: list[tuple[int, str]]


def index_items(rows: list[tuple[int, str]], q: int = Q, rate: float = RATE) -> Items:
    ids, codes, short = [], [], []
    for i, text in rows:
        folded, _ = normalise((text or "").encode())
        while len(folded) and folded[0] == 32:
            folded = folded[1:]
        while len(folded) and folded[-1] == 32:
            folded = folded[:-1]
        if len(folded) >= q:
            ids.append(i)
            codes.append(folded)
        elif len(folded):
            short.append((i, folded.tobytes().decode("utf-32-le")))
    m = np.array([len(c) for c in codes], np.int64)
    edits = np.minimum((rate * m + 1e-9).astype(np.int64), (m - q) // q)
    bound = m - q + 1 - q * edits
    hashes = [grams(c, q) for c in codes]
    flat = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
    item = np.repeat(np.arange(len(codes)), [len(h) for h in hashes])
    place = np.concatenate([np.arange(len(h)) for h in hashes]) if hashes else np.zeros(0, np.int64)
    order = np.argsort(flat, kind="stable")
    keys, first = np.unique(flat[order], return_index=True)
    flags = np.zeros(1 << FLAG_BITS, bool)
    flags[(keys >> np.uint64(64 - FLAG_BITS)).astype(np.int64)] = True
    size = np.floor(np.log2(np.maximum(m, 1))).astype(int)
    classes = [(int((m + 2 * edits)[size == s].max()), int(bound[size == s].min())) for s in np.unique(size)]
    return Items(np.array(ids, np.int64), codes, edits, bound, keys, np.append(first, len(flat)), item[order], place[order], flags, classes, short)


def align(item: np.ndarray, text: np.ndarray, edits: int) -> tuple[int, int, int] | None:
    """(distance, start, end) of the best place of the whole item in ``text``, or None.

    Row i holds the cost of the item's first i characters ending at each place of the text;
    a start is free anywhere. Costs over the budget cannot recover and end the search. Of
    equal distances the first end and the latest start win.
    """
    if not len(text):
        return None
    width = len(text) + 1
    steps = np.arange(width)
    big = 1 << 20  # cost and start in one number: cost * big + (big - 1 - start)
    if width >= big:
        raise ValueError("region too long")
    cost = big - 1 - steps
    for i, c in enumerate(item):
        over = cost + big
        fresh = np.empty(width, np.int64)
        fresh[0] = over[0]
        fresh[1:] = np.minimum(over[1:], cost[:-1] + np.where(text == c, 0, big))
        # Skipped characters of the text: a running minimum along the row.
        cost = np.minimum.accumulate(fresh - steps * big) + steps * big
        if cost.min() >= (edits + 1) * big:
            return None
    end = int(np.argmin(cost // big))
    distance = int(cost[end] // big)
    return (distance, int(big - 1 - cost[end] % big), end) if distance <= edits else None


def regions_in(part: tokens.Slice, items: Items, q: int = Q) -> list[list[tuple[int, int, int, int]]]:
    """Regions (item id, start, end, distance) of each text of a slice of raw bytes."""
    n = len(part.bounds) - 1
    out: list[list[tuple[int, int, int, int]]] = [[] for _ in range(n)]
    folded = [normalise(part.data[part.bounds[i] : part.bounds[i + 1]].tobytes()) for i in range(n)]
    for i in range(n if items.short else 0):
        text, places = " " + folded[i][0].tobytes().decode("utf-32-le", "surrogatepass") + " ", folded[i][1]
        for name, word in items.short:
            at = text.find(word)
            while at >= 0:
                if not text[at - 1].isalnum() and not text[at + len(word)].isalnum():
                    out[i].append((name, int(places[at - 1]), int(places[at + len(word) - 2]) + 1, 0))
                at = text.find(word, at + 1)
    if not len(items.ids):
        return out
    bounds = np.concatenate([[0], np.cumsum([len(c) for c, _ in folded])])
    codes = np.concatenate([c for c, _ in folded]) if n else np.zeros(0, np.uint32)
    hashes = grams(codes, q)
    if not len(hashes):
        return out
    hit = items.flags[(hashes >> np.uint64(64 - FLAG_BITS)).astype(np.int64)]
    total = np.concatenate([[0], np.cumsum(hit)])
    at = np.flatnonzero(hit)
    dense = np.zeros(len(at), bool)
    for width, least in items.classes:
        # A hit can belong to a match only if some window of this width around it is dense.
        low, high = np.maximum(at - width, 0), np.minimum(at + width, len(hashes))
        dense |= total[high] - total[low] >= least
    at = at[dense]
    row = np.searchsorted(bounds, at, side="right") - 1
    inside = at + q <= bounds[row + 1]
    at, row = at[inside], row[inside]
    gram = np.searchsorted(items.keys, hashes[at])
    gram[gram == len(items.keys)] = 0
    real = items.keys[gram] == hashes[at]
    at, row, gram = at[real], row[real], gram[real]
    times = items.first[gram + 1] - items.first[gram]
    posting = np.repeat(items.first[gram], times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
    item = items.item[posting]
    longest = max(len(c) for c in items.codes)
    diagonal = np.repeat(at - bounds[row], times) - items.place[posting] + longest
    row = np.repeat(row, times)
    stride = items.edits[item] + 1
    band = diagonal // stride
    names, counts = np.unique(np.stack([np.concatenate([row, row]), np.concatenate([item, item]), np.concatenate([band, band - 1])], axis=1).view([("row", np.int64), ("item", np.int64), ("band", np.int64)]).ravel(), return_counts=True) if len(row) else (np.zeros(0, [("row", np.int64), ("item", np.int64), ("band", np.int64)]), np.zeros(0, np.int64))
    for name, count in zip(names, counts):
        i, k, b = int(name["row"]), int(name["item"]), int(name["band"])
        if count < items.bound[k]:
            continue
        e, m = int(items.edits[k]), len(items.codes[k])
        text, places = folded[i]
        low = max(0, b * (e + 1) - longest - e)
        high = min(len(text), (b + 2) * (e + 1) - longest + m + e)
        best = align(items.codes[k], text[low:high], e) if high > low else None
        if best:
            distance, start, end = best
            out[i].append((int(items.ids[k]), int(places[low + start]), int(places[low + end - 1]) + 1, distance))
    return [_best(r) for r in out]


def _best(found: list[tuple[int, int, int, int]]) -> list[tuple[int, int, int, int]]:
    """Of overlapping regions of one item, the closest; by start, then item."""
    kept: list[tuple[int, int, int, int]] = []
    for r in sorted(set(found), key=lambda r: (r[0], r[3], r[1], r[2])):
        if not any(k[0] == r[0] and k[1] < r[2] and r[1] < k[2] for k in kept):
            kept.append(r)
    return sorted(kept, key=lambda r: (r[1], r[0]))


def _blocks(items: DataFrame, id_col: str, text_col: str, q: int, rate: float) -> Iterator[Items]:
    """Indexes of all items, a bounded block at a time."""
    rows = items.where(F.col(text_col).isNotNull() & F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).distinct()
    chars = rows.agg(F.sum(F.length("text")).alias("n")).first()["n"] or 0
    blocks = int(-(-chars // (BLOCK_CHARS // 2)))
    for b in range(blocks):
        here = rows.where(F.pmod(F.xxhash64("id"), F.lit(blocks)) == b).orderBy("id", "text").collect()
        yield index_items([(r["id"], r["text"]) for r in here], q, rate)


def find_regions(docs: DataFrame, items: DataFrame, text_col: str = "text", item_id: str = "item_id", item_text: str = "text", q: int = Q, rate: float = RATE, out_col: str = "regions") -> DataFrame:
    """All columns of ``docs`` plus ``out_col``: where items occur within their budgets.

    A column of that name must not exist.
    """
    spark = docs.sparkSession
    ship(spark)
    if out_col in docs.columns:
        raise ValueError(f"the documents have a column {out_col}")
    out = docs.withColumn(out_col, F.array().cast(REGIONS))
    names = docs.columns
    place = names.index(text_col)
    for index in _blocks(items, item_id, item_text, q, rate):
        sent = spark.sparkContext.broadcast(index)

        def scan(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            shape = pa.list_(pa.struct([("item_id", pa.int64()), ("start", pa.int32()), ("end", pa.int32()), ("distance", pa.int32())]))
            for batch in batches:
                found: list[list[tuple[int, int, int, int]]] = []
                for part in tokens.slices(batch.column(place), lower=False):
                    found += regions_in(part, sent.value, q)
                old = batch.column(len(names)).to_pylist()
                rows = [o + [dict(zip(("item_id", "start", "end", "distance"), r)) for r in f] for o, f in zip(old, found)]
                yield pa.RecordBatch.from_arrays([*batch.columns[: len(names)], pa.array(rows, shape)], names=[*names, out_col])

        out = out.mapInArrow(tokens.lean(scan), out.schema)
    return out


def decontaminate(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The documents, all columns kept, in which no item occurs."""
    found = find_regions(docs, items, out_col="_linkmesh_regions", **options)
    return found.where(F.size("_linkmesh_regions") == 0).drop("_linkmesh_regions")


def op3_decontamination(spark, sf_dir: str) -> DataFrame:
    """Benchmark items in every text of ``documents``."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = find_regions(docs, table(spark, sf_dir, "benchmark"))
    told = F.transform("regions", lambda r: F.concat_ws(":", r["item_id"].cast("string"), r["start"].cast("string"), r["end"].cast("string"), r["distance"].cast("string")))
    return found.select("doc_id", F.size("regions").cast("long").alias("n_regions"), (F.size("regions") > 0).alias("contaminated"), F.array_join(told, ",").alias("regions"))
