"""Near-duplicate passages inside documents, by compact windows of min-hashes.

A text is the sequence of its overlapping five-word shingles. For one hash function, each
subsequence has a smallest shingle; the Cartesian tree over the hashes groups all
subsequences with the same smallest place c into one compact window [l, r]: those that
start in [l, c] and end in [c, r]. Only windows that can hold the least passage length are
kept, about twice the length of the text divided by that length. The trees of many texts
are cut level by level, all segments of a level in one pass.

Two passages with similarity J share their smallest shingle under one function with
probability J. Windows of equal smallest shingle meet; where windows of a pair of documents
overlap under at least ``need`` of the ``functions``, the region is a candidate. It is
verified on the shingles themselves (inside one document each meeting of two windows is a
candidate, split midway between its two places, unless the passages found in the document so
far cover its later side): its best-scoring stretches of shared shingles (shared
+1, other -3, so that three quarters are shared) must be long enough and their two sides
must reach the similarity as sets.

Equal texts form a class first; only one text of each goes on. Windows that share their
shingle are linked to the first one and to the one before, never all to all: inside a chunk
of texts first, so that a passage that a third of all texts hold sends one window a chunk.
With 6 functions and 2 needed, a compared pair of passages at exactly 0.75 is missed with a
probability of 0.005.

The first and the one before may share only a stock line. So a second round looks at each
run of the least length: an exact repeat meets under every function, so runs whose windows
met under all of the first ``EXACT`` functions are keyed by all their words. Equal keys are
real repeats, so linking to the first one loses none; those that no verified passage covers
get a row.

For near repeats a third round takes all holders of two shingles that are smallest in one
stretch, under two functions. A stretch none of whose rows covers both shingles is compared
with every earlier holder: as pairs in lists of up to ``PAIRED`` holders; in larger ones
holders and visitors meet in blocks, where products of shingle counts and scores that any
passage must reach leave few pairs to verify. Of these, rows that cover no word beyond the
earlier rows are left out. So the words of a stretch that meets a similar one are covered by
rows to earlier holders, if not to all of them.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkmesh.llm import tokens
from linkmesh.llm.common import table
from linkmesh.shipping import ship
from linkmesh.staging import Stage, few

WIDTH = 5
LEAST_WORDS = 50
PERCENT = 75
FUNCTIONS = 6
NEED = 2
EXACT = 3
CHUNK = 1 << 21
PART_WINDOWS = 400_000
BROADCAST_IDS = 1_000_000
#: Holders of two shingles up to this number meet as pairs; more of them meet in blocks.
PAIRED = 64
BLOCK = 2048
#: Blocks of crowds that one task is to look at.
VISITS_IN_TASK = 16
#: Candidates of one visitor that are verified together at first, and at most.
TOGETHER = 8, 512
#: Places of the longer side of a pair that is verified in arrays, at most (a power of two), and cells of such arrays.
PLACES, CELLS = 1 << 11, 1 << 17
#: Meetings inside one document that are verified together at first.
INSIDE = 4
_SCRAMBLE = 0x9E3779B1 & 0xFFFFFF | 1
_UNSCRAMBLE = pow(_SCRAMBLE, -1, 1 << 24)
_LOW = np.uint64((1 << 24) - 1)


def _salted(shingles: np.ndarray, function: int) -> np.ndarray:
    return tokens.mix(shingles ^ np.uint64((function + 1) * 0x9FB21C651E98DF25 % (1 << 64)))


def compact_windows(hashes: np.ndarray, start: np.ndarray, end: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(l, c, r), r inclusive, of all windows of at least ``least`` places in the segments [start, end).

    Equal hashes are ordered by a scrambled place, so that the trees stay shallow. At most
    2**24 places.
    """
    place = np.arange(len(hashes), dtype=np.uint64)
    value = np.append((hashes & ~_LOW) | (place * np.uint64(_SCRAMBLE) & _LOW), np.uint64(0))
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    keep = end - start >= least
    low, high = start[keep], end[keep]
    while len(low):
        cuts = np.empty(2 * len(low), np.int64)
        cuts[0::2], cuts[1::2] = low, high
        smallest = np.minimum.reduceat(value, cuts)[0::2]
        at = ((smallest & _LOW) * np.uint64(_UNSCRAMBLE) & _LOW).astype(np.int64)
        out.append((low, at, high - 1))
        left, right = at - low >= least, high - at - 1 >= least
        low, high = np.concatenate([low[left], at[right] + 1]), np.concatenate([at[left], high[right]])
        order = np.argsort(low, kind="stable")
        low, high = low[order], high[order]
    if not out:
        none = np.zeros(0, np.int64)
        return none, none, none
    return tuple(np.concatenate(x) for x in zip(*out))


def _pack(x: np.ndarray) -> bytes:
    planes = np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T)
    return zstandard.ZstdCompressor(level=1).compress(planes.tobytes())


def _unpack(b: bytes, kind: type) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(b), np.uint8).reshape(np.dtype(kind).itemsize, -1)
    return np.ascontiguousarray(planes.T).view(kind).ravel()


def _pack_parts(part: np.ndarray, parts: int, cols: list[tuple[np.ndarray, type]]) -> dict[str, pa.Array]:
    """Columns of rows, dealt to parts: one packed row for each part that has any."""
    order = np.argsort(part.astype(np.uint16 if parts <= 1 << 16 else np.int64), kind="stable")
    edges = np.searchsorted(part[order], np.arange(parts + 1))
    some = np.flatnonzero(np.diff(edges))
    cols = [x[order].astype(kind) for x, kind in cols]
    packed = []
    for p in some:
        pieces = [_pack(x[edges[p] : edges[p + 1]]) for x in cols]
        packed.append(np.array([len(x) for x in pieces], np.int32).tobytes() + b"".join(pieces))
    return {"part": pa.array(some, pa.int32()), "packed": pa.array(packed, pa.binary())}


def _unpack_parts(packed: pa.ChunkedArray, kinds: tuple[type, ...]) -> list[np.ndarray]:
    rows: list[list[np.ndarray]] = []
    for x in packed:
        data = x.as_buffer()
        edges = 4 * len(kinds) + np.cumsum([0, *np.frombuffer(data, np.int32, len(kinds))])
        rows.append([_unpack(data[int(p) : int(q)], kind) for p, q, kind in zip(edges[:-1], edges[1:], kinds)])
    return [np.concatenate(x) for x in zip(*rows)]


#: Kinds of the packed columns of a window: key, document, function, place, places before and after it.
_WINDOW = (np.uint64, np.int64, np.uint8, np.int32, np.int32, np.int32)
#: Kinds of the packed columns of a collision: documents a and b, function, place, places before and after it, the same of b.
_COLLISION = (np.int64, np.int64, np.uint8, *[np.int32] * 6)
#: Packed rows: first windows by key (kind 0), collisions by document a (1), and windows that met others by document (2).
_PACKED = "kind int, part int, packed binary"


def _order(key: np.ndarray, name: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Places in the order of (key, name, at); few keys repeat, and only these are sorted by all three."""
    order = np.argsort(key)
    same = np.zeros(len(key) + 1, bool)
    np.equal(key[order[1:]], key[order[:-1]], out=same[1:-1])
    again = np.flatnonzero(same[1:] | same[:-1])
    some = order[again]
    order[again] = some[np.lexsort((at[some], name[some], key[some]))]
    return order


def _star(key: np.ndarray, doc: np.ndarray, f: np.ndarray, l: np.ndarray, c: np.ndarray, r: np.ndarray) -> tuple[np.ndarray, list[np.ndarray], list[np.ndarray]]:
    """Link equal keys to the first and to the one before, in (document, place) order.

    Returns the places of the firsts, the collisions as columns of ``_COLLISION`` (a is the later side), and the windows
    that met others as columns of ``_WINDOW``.
    """
    order = _order(key, doc, c)
    key, doc, f, l, c, r = (x[order] for x in (key, doc, f, l, c, r))
    begins = np.ones(len(key), bool)
    begins[1:] = key[1:] != key[:-1]
    first = np.maximum.accumulate(np.where(begins, np.arange(len(key)), 0))
    later = np.flatnonzero(~begins)
    a = np.concatenate([later, later[first[later] != later - 1]])
    b = np.concatenate([first[later], later[first[later] != later - 1] - 1])
    keep = (doc[a] != doc[b]) | (c[a] != c[b])
    a, b = a[keep], b[keep]
    window = [key, doc, f, c, c - l, r - c]
    met = np.zeros(len(key), bool)
    met[a] = met[b] = True
    return order[begins], [doc[a], doc[b], f[a], *(x[i] for i in (a, b) for x in window[3:])], [x[met] for x in window]


def _packs(kind: int, part: np.ndarray, parts: int, cols: list[np.ndarray], kinds: tuple[type, ...]) -> pa.RecordBatch:
    """Columns of rows as packed rows of ``_PACKED``."""
    packs = _pack_parts((tokens.mix(part.view(np.uint64)) % np.uint64(parts)).astype(np.int64) if kind else (part % np.uint64(parts)).astype(np.int64), parts, list(zip(cols, kinds)))
    return pa.RecordBatch.from_pydict({"kind": pa.array(np.full(len(packs["part"]), kind, np.int32)), **packs})


def _met_packs(collisions: list[np.ndarray], met: list[np.ndarray], parts: int) -> list[pa.RecordBatch]:
    return [_packs(1, collisions[0], parts, collisions, _COLLISION), _packs(2, met[1], parts, met, _WINDOW)] if len(met[0]) else []


def _windows(docs: DataFrame, parts: int, width: int, least: int, functions: int) -> DataFrame:
    """From (id, text): rows of ``_PACKED``, with the collisions inside chunks."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        seen = 0

        def flush() -> Iterator[pa.RecordBatch]:
            key, doc, f, l, c, r = (np.concatenate(x) for x in zip(*held))
            firsts, *met = _star(key, doc, f, l, c, r)
            yield from _met_packs(*met, parts)
            key, doc, f, l, c, r = (x[firsts] for x in (key, doc, f, l, c, r))
            yield _packs(0, key, parts, [key, doc, f, c, c - l, r - c], _WINDOW)

        for batch in batches:
            ids = batch.column(0).to_numpy()
            for part in tokens.slices(batch.column(1)):
                w = tokens.words(part)
                seen += len(w.hash)
                if len(w.hash) < width:
                    continue
                shingles = tokens.shingle_hashes(w.hash, width)
                start, end = w.first[:-1], np.maximum(w.first[1:] - width + 1, w.first[:-1])
                for f in range(functions):
                    l, c, r = compact_windows(_salted(shingles, f), start, end, least)
                    if len(c):
                        row = np.searchsorted(start, c, side="right") - 1
                        # Empty texts share a start with the next one: the last of equals holds the place.
                        zero = start[row]
                        held.append([_salted(shingles[c], f + 64), ids[part.row + row], np.full(len(c), f), l - zero, c - zero, r - zero])
            if seen >= CHUNK and held:
                yield from flush()
                held, seen = [], 0
        if held:
            yield from flush()

    return docs.mapInArrow(tokens.lean(scan), _PACKED)


def _met(windows: DataFrame, parts: int) -> DataFrame:
    """Collisions between the first windows of all chunks, part by part, and the windows that met."""

    def one(group: pa.Table) -> pa.Table:
        key, doc, f, c, before, after = _unpack_parts(group.column("packed"), _WINDOW)
        _, *met = _star(key, doc, f.astype(np.int64), c - before, c, c + after)
        return pa.Table.from_batches(_met_packs(*met, parts), pa.schema([("kind", pa.int32()), ("part", pa.int32()), ("packed", pa.binary())]))

    return windows.where("kind = 0").select("part", "packed").groupBy("part").applyInArrow(one, _PACKED)


def _regions(collisions: DataFrame, need: int) -> DataFrame:
    """Regions (a, b, la, ra, lb, rb) of pairs of documents where windows overlap under enough functions.

    Inside one document each collision stays by itself, as merged ones would share one split:
    rows with a null b, whose ``met`` lists them.
    """
    def one(group: pa.Table) -> pa.Table:
        a, b, f, ca, la, ra, cb, lb, rb = _unpack_parts(group.column("packed"), _COLLISION)
        la, ra, lb, rb = ca - la, ca + ra, cb - lb, cb + rb
        order = np.lexsort((ra, la, b, a))
        order = order[a[order] != b[order]]
        x, y, low, high = a[order], b[order], la[order].astype(np.int64), ra[order].astype(np.int64)
        pair = np.ones(len(order), bool)
        pair[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
        far = np.cumsum(pair) << 32
        past = np.maximum.accumulate(far + high)
        pair[1:] |= (far + low)[1:] > past[:-1]
        at = np.flatnonzero(pair)
        bits = np.left_shift(1, f[order].astype(np.int64))
        fs = np.bitwise_or.reduceat(bits, at) if len(at) else bits
        enough = np.bitwise_count(fs) >= need
        sides = [(how.reduceat(v[order], at) if len(at) else v[order])[enough] for how, v in ((np.minimum, la), (np.maximum, ra), (np.minimum, lb), (np.maximum, rb))]
        own = np.flatnonzero(a == b)
        own = own[np.lexsort([v[own] for v in (cb, ca, rb, lb, ra, la, a)])]
        cols = [v[own] for v in (a, la, ra, lb, rb, ca, cb)]
        new = np.ones(len(own), bool)
        new[1:] = np.any([v[1:] != v[:-1] for v in cols], axis=0)
        name, *cols = (v[new] for v in cols)
        to = _begins(name)
        met = pa.StructArray.from_arrays([pa.array(v) for v in cols], ["la", "ra", "lb", "rb", "ca", "cb"])
        met = pa.ListArray.from_arrays(pa.array(np.append(to, len(name)).astype(np.int32)), met)
        names = ["a", "b", "la", "ra", "lb", "rb", "met"]
        regions = pa.table([*(pa.array(v[at][enough]) for v in (x, y)), *map(pa.array, sides), pa.nulls(int(enough.sum()), met.type)], names=names)
        inside = pa.table([pa.array(name[to]), pa.nulls(len(to), pa.int64()), *[pa.nulls(len(to), pa.int32())] * 4, met], names=names)
        return pa.concat_tables([regions, inside])

    return collisions.where("kind = 1").select("part", "packed").groupBy("part").applyInArrow(one, "a long, b long, la int, ra int, lb int, rb int, met array<struct<la: int, ra: int, lb: int, rb: int, ca: int, cb: int>>")


def _shingles_of(texts: pa.Array, width: int) -> list[bytes]:
    """32-bit shingle hashes of each text, in order."""
    out = []
    for part in tokens.slices(texts):
        w = tokens.words(part)
        # Runs that reach into the next text are computed as well, and cut off.
        run = (tokens.shingle_hashes(w.hash, width) >> np.uint64(32)).astype("<u4") if len(w.hash) >= width else np.zeros(0, "<u4")
        out += [run[p : max(p, q - width + 1)].tobytes() for p, q in zip(w.first[:-1], w.first[1:])]
    return out


def _scores(hits: np.ndarray, penalty: int) -> tuple[np.ndarray, np.ndarray]:
    """Sums of +1 for a hit and -penalty for a miss up to each place, and the least of them so far."""
    score = np.zeros(len(hits) + 1, np.int64)
    np.add.accumulate(hits * np.int64(penalty + 1) - penalty, out=score[1:])
    return score, np.minimum.accumulate(score)


def _best_stretch(hits: np.ndarray, penalty: int, least: int) -> tuple[int, int]:
    """Bounds of the stretch with the highest score: +1 for a hit, -penalty for a miss."""
    score, floor = _scores(hits, penalty)
    end = int((score[1:] - floor[:-1]).argmax()) + 1
    return end - 1 - int(score[:end][::-1].argmin()), end


def _longest_stretch(hits: np.ndarray, penalty: int, least: int) -> tuple[int, int]:
    """Bounds of the longest stretch whose score is not negative, (0, 0) if it is shorter than ``least``."""
    score, floor = _scores(hits, penalty)
    if not (score[least:] >= floor[: max(len(score) - least, 0)]).any():
        return 0, 0
    start = np.searchsorted(-floor, -score, side="left")
    end = int((np.arange(len(score)) - start).argmax())
    return int(start[end]), end


class Codes:
    """Many runs of shingles as small numbers, the same for equal shingles, and tables to look these up in."""

    def __init__(self, runs: list[np.ndarray]):
        edges = np.cumsum([0, *(len(x) for x in runs)])
        known, code = np.unique(np.concatenate(runs), return_inverse=True) if len(runs) else (np.zeros(0), np.zeros(0, np.int64))
        self.runs = [code[i:j] for i, j in zip(edges[:-1], edges[1:])]
        self._in = np.zeros(len(known), bool)
        self._at = np.zeros(len(known), np.int64)
        self._count = np.arange(max(map(len, runs), default=0))
        self._earlier: dict[int, np.ndarray] = {}

    def earlier(self, i: int) -> np.ndarray:
        """For every place of run ``i`` the place before it that holds the same shingle, or -1."""
        if i not in self._earlier:
            run = self.runs[i]
            order = np.argsort(run, kind="stable")
            again = np.flatnonzero(run[order][1:] == run[order][:-1])
            self._earlier[i] = out = np.full(len(run), -1, np.int32)
            out[order[again + 1]] = order[again]
        return self._earlier[i]

    def among(self, a: np.ndarray, others: list[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray], int]:
        """``a`` and parts of other runs as the numbers below n of the shingles in ``a``; n, the last result, is for all others."""
        known, own = np.unique(a, return_inverse=True)
        self._at[known] = np.arange(len(known))
        self._in[known] = True
        out = [np.where(self._in[x], self._at[x], len(known)) for x in others]
        self._in[known] = False
        return own, out, len(known)

    def inside(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Which places of ``a`` hold a shingle of ``b``."""
        self._in[b] = True
        out = self._in[a]
        self._in[b] = False
        return out

    def distinct(self, a: np.ndarray) -> int:
        self._at[a] = self._count[: len(a)]
        return int(np.count_nonzero(self._at[a] == self._count[: len(a)]))


def verify(a: np.ndarray, b: np.ndarray, least: int, percent: int = PERCENT, codes: Codes | None = None) -> list[tuple[int, int, int, int, float]]:
    """Common stretches of two shingle runs: (start, end, start, end, similarity), ends exclusive.

    The best stretch of ``a`` is taken first, then what lies before and after it. A stretch
    whose sides are not similar enough as sets is looked at again with heavier penalties,
    so that good parts of it are found; the last penalty leaves exact repeats only. Where
    nothing is found so, the longest stretches with few enough misses are looked at. With
    ``codes``, ``a`` and ``b`` are parts of its runs.
    """
    if codes is None:
        codes = Codes([a, b])
        a, b = codes.runs
    shared, out = codes.inside(a, b), []
    # All that is looked at below scores at least zero under the lightest penalty.
    if 4 * np.count_nonzero(shared) < 3 * least:
        return out
    score, floor = _scores(shared, 3)
    if not (score[least:] >= floor[: max(len(score) - least, 0)]).any():
        return out
    number = np.concatenate([[0], np.cumsum(shared)])

    def similar(start: int, end: int, stretch, penalty: int) -> tuple[int, int, float] | None:
        part = a[start:end]
        hits = codes.inside(b, part)
        t, u = stretch(hits, penalty, least)
        if u - t < least:
            return None
        both = codes.distinct(b[t:u][hits[t:u]])
        united = codes.distinct(part) + codes.distinct(b[t:u]) - both
        return (t, u, both / united) if 100 * both >= percent * united else None

    open_parts = [(0, len(a), 0)]
    while open_parts:
        lo, hi, level = open_parts.pop()
        if hi - lo < least or 4 * (number[hi] - number[lo]) < 3 * least:
            continue
        penalty = (3, 8, 1 << 24)[level]
        start, end = _best_stretch(shared[lo:hi], penalty, least)
        start, end = lo + start, lo + end
        if end - start < least:
            continue
        found = similar(start, end, _best_stretch, penalty)
        if found:
            out.append((start, end, *found))
        elif level < 2:
            open_parts.append((start, end, level + 1))
        open_parts += [(lo, start, level), (end, hi, level)]
    # Equal sizes reach 75 % with up to one miss in seven.
    open_parts = [] if out else [(0, len(a), 3), (0, len(a), 6)]
    while open_parts:
        lo, hi, penalty = open_parts.pop()
        if 4 * (number[hi] - number[lo]) < 3 * least:
            continue
        start, end = _longest_stretch(shared[lo:hi], penalty, least)
        start, end = lo + start, lo + end
        if end - start < least:
            continue
        found = similar(start, end, _longest_stretch, penalty)
        if found:
            out.append((start, end, *found))
            open_parts = [x for x in open_parts if x[:2] != (lo, hi)]
        open_parts += [(x, y, penalty) for x, y in ((lo, start), (end, hi)) if y - x >= least]
    return sorted(out)


def _stretches(hits: np.ndarray, low: np.ndarray, high: np.ndarray, penalty: np.ndarray, least: int, longest: bool) -> tuple[np.ndarray, np.ndarray]:
    """For each row of hits, within [low, high), what ``_best_stretch`` or ``_longest_stretch`` gives; nothing gives no length."""
    rows, size = hits.shape
    place, row = np.arange(size + 1, dtype=np.int32), np.arange(rows)
    low, high = low[:, None], high[:, None]
    # Any penalty beyond the length leaves runs of hits only.
    cost = -np.minimum(penalty, size + 1).astype(np.int32)[:, None]
    score = np.zeros((rows, size + 1), np.int32)
    step = np.where(hits, np.int32(1), cost)
    if low.any() or (high < size).any():
        step *= (place[:-1] >= low) & (place[:-1] < high)
    np.cumsum(step, axis=1, out=score[:, 1:])
    if longest:
        start, end = np.zeros(rows, np.int64), np.zeros(rows, np.int64)
        floor = np.minimum.accumulate(score, axis=1)
        # Outside of [low, high) scores stay as they are, so this leaves out only rows without such a stretch.
        some = (score[:, least:] >= floor[:, : max(size + 1 - least, 0)]).any(axis=1)
        if not some.all():
            if some.any():
                start[some], end[some] = _stretches(hits[some], low[some, 0], high[some, 0], penalty[some], least, longest)
            return start, end
        span = 2 * (int(-cost.min(initial=-1)) + 2) * (size + 2)
        floor = np.minimum.accumulate(np.where(place >= low, score, span // 2 - 1), axis=1)
        start = np.searchsorted((row[:, None] * span - floor).ravel(), (row[:, None] * span - score).ravel(), side="left").reshape(score.shape) - row[:, None] * (size + 1)
        end = np.where((place >= low) & (place <= high), place - start, -1).argmax(axis=1)
        return start[row, end], end
    floor = np.minimum.accumulate(score[:, :-1], axis=1)
    gain = score[:, 1:] - floor
    end = gain.argmax(axis=1)
    least = (score[:, :-1] == floor[row, end][:, None]) & (place[:-1] <= end[:, None])
    start = size - 1 - least[:, ::-1].argmax(axis=1)
    return start, np.where(gain[row, end] > 0, end + 1, start)


def verify_many(
    codes: Codes, m: int, others: list[int], least: int, percent: int = PERCENT, new: np.ndarray | None = None, spots: np.ndarray | None = None
) -> list[list[tuple[int, int, int, int, float]]]:
    """What ``verify`` gives for run ``m`` of ``codes`` and each of the other runs, with all of these in arrays.

    With ``new`` and ``spots``, only stretches that hold a place marked in ``new`` or both places of a spot need to be given.
    """
    own, numbers, none = codes.among(codes.runs[m], [codes.runs[n] for n in others])
    size, before = len(own), codes.earlier(m)
    out: list[list[tuple[int, int, int, int, float]]] = [[] for _ in others]
    lengths = np.array([len(x) for x in numbers], np.int32)
    if size < least or max(lengths, default=0) < least:
        return out
    held = np.arange(lengths.max()) < lengths[:, None]
    theirs, past = np.full(held.shape, none), np.full(held.shape, -1, np.int32)
    theirs[held], past[held] = np.concatenate(numbers), np.concatenate([codes.earlier(n) for n in others])
    # The other side of a passage scores at least zero, too, and without repeated shingles 3 * least where a hit counts 4.
    plain = (past < 0).all(axis=1) & (before < 0).all()
    score = np.zeros((len(others), theirs.shape[1] + 1), np.int32)
    np.cumsum(np.where(theirs < none, np.where(plain, 4, 1).astype(np.int32)[:, None], np.int32(-3)), axis=1, out=score[:, 1:])
    score[:, least:] -= np.minimum.accumulate(score[:, : theirs.shape[1] + 1 - least], axis=1)
    may = np.flatnonzero((score[:, least:] >= np.where(plain, 3 * least, 0)[:, None]).any(axis=1))
    if not len(may):
        return out
    theirs, past, lengths = theirs[may], past[may], lengths[may]
    known = np.zeros((len(may), none + 1), bool)
    known[np.arange(len(may))[:, None], theirs] = True
    known[:, none] = False
    found = _stretches_of(known[:, own], own[None], before[None], np.full(len(may), size, np.int32), theirs, past, lengths, none, least, percent, new, spots)
    for i, rows in zip(may.tolist(), found):
        out[i] = rows
    return out


def _stretches_of(
    shared: np.ndarray, own: np.ndarray, before: np.ndarray, sizes: np.ndarray, theirs: np.ndarray, past: np.ndarray, lengths: np.ndarray, none: int, least: int, percent: int, new: np.ndarray | None = None, spots: np.ndarray | None = None
) -> list[list[tuple[int, int, int, int, float]]]:
    """What ``verify`` gives for pairs of runs, a row of each array for each pair.

    ``own`` and ``theirs`` hold shingles as numbers below ``none``, the same for equal ones of a pair; ``none`` is for those
    of the second run that the first one does not hold, and behind the ends ``sizes`` and ``lengths``. ``shared`` tells the places
    of the first run that the second one holds, ``before`` and ``past`` the place of the same shingle before each place, or
    -1. One row of ``own`` and ``before`` may stand for all pairs.
    """
    size, out = shared.shape[1], [[] for _ in shared]
    place = np.arange(size, dtype=np.int32)
    number = np.concatenate([np.zeros((len(shared), 1), np.int32), np.cumsum(shared, axis=1, dtype=np.int32)], axis=1)
    marked = np.concatenate([[0], np.cumsum(new)]) if new is not None else None

    def rounds(tasks: tuple[np.ndarray, ...], penalties: tuple[int, ...], longest: bool, later: list | None = None) -> np.ndarray:
        """Look at parts (pair, lo, hi, level) and what is left of them; tells pairs of which the first part was found.

        Parts that need not be given are put off to ``later``.
        """
        whole, first = np.zeros(len(shared), bool), True
        pair, lo, hi, level = tasks
        while True:
            # Stretches that score at least zero under the lightest penalty hold three hits in four places.
            some = (hi - lo >= least) & (4 * (number[pair, hi] - number[pair, lo]) >= 3 * least)
            pair, lo, hi, level = (x[some] for x in (pair, lo, hi, level))
            if later is not None and marked is not None:
                some = marked[hi] > marked[lo]
                some |= ((spots[:, 0] >= lo[:, None]) & (spots[:, 1] < hi[:, None])).any(axis=1)
                later.append(tuple(x[~some] for x in (pair, lo, hi, level)))
                pair, lo, hi, level = (x[some] for x in (pair, lo, hi, level))
            if not len(pair):
                return whole
            penalty = np.array(penalties)[level]
            start, end = _stretches(shared[pair], lo, hi, penalty, least, longest)
            some = end - start >= least
            pair, lo, hi, level, penalty, start, end = (x[some] for x in (pair, lo, hi, level, penalty, start, end))
            part = (place >= start[:, None]) & (place < end[:, None])
            known = np.zeros((len(pair), none + 1), bool)
            row, column = np.nonzero(part)
            known[row, own[pair[row] if len(own) > 1 else 0, column]] = True
            hits = known[np.arange(len(pair))[:, None], theirs[pair]]
            t, u = _stretches(hits, np.zeros_like(start), lengths[pair], penalty, least, longest)
            other = np.arange(theirs.shape[1], dtype=np.int32)
            other = (other >= t[:, None]) & (other < u[:, None]) & (past[pair] < t[:, None])
            both = np.count_nonzero(other & hits, axis=1)
            united = np.count_nonzero(part & ((before[pair] if len(before) > 1 else before) < start[:, None]), axis=1) + np.count_nonzero(other, axis=1) - both
            found = (u - t >= least) & (100 * both >= percent * united)
            for i in np.flatnonzero(found):
                out[pair[i]].append((int(start[i]), int(end[i]), int(t[i]), int(u[i]), float(both[i] / united[i])))
            if first:
                whole[pair[found]], first = True, False
            again = ~found & (level < len(penalties) - 1)
            pair, lo, hi, level = (np.concatenate(x) for x in ((pair[again], pair, pair), (start[again], lo, end), (end[again], start, hi), (level[again] + 1, level, level)))
            lo, hi = lo.astype(np.int32), hi.astype(np.int32)

    def wholes(pair: np.ndarray) -> tuple[np.ndarray, ...]:
        return pair, np.zeros(len(pair), np.int32), sizes[pair], np.zeros(len(pair), np.int32)

    def unfound() -> np.ndarray:
        return np.array([not x for x in out])

    later: list[tuple[np.ndarray, ...]] = []
    rounds(wholes(np.arange(len(shared))), (3, 8, 1 << 24), False, later)
    # What was put off may tell whether the longest stretches are to be looked at.
    if later:
        pair, *rest = (np.concatenate(x) for x in zip(*later))
        some = unfound()[pair]
        rounds((pair[some], *(x[some] for x in rest)), (3, 8, 1 << 24), False)
    rest = np.flatnonzero(unfound())
    whole = rounds(wholes(rest), (6,), True, [])
    rounds(wholes(rest[~whole[rest]]), (3,), True, [])
    return [sorted(x) for x in out]


def verify_pairs(xs: list[np.ndarray], ys: list[np.ndarray], least: int, percent: int = PERCENT) -> list[list[tuple[int, int, int, int, float]]]:
    """What ``verify`` gives for each pair of runs; pairs of about the same length are looked at in arrays."""
    out: list[list[tuple[int, int, int, int, float]]] = [[] for _ in xs]
    sizes = np.array([[len(x) for x in xs], [len(y) for y in ys]], np.int64).reshape(2, -1)
    longer, ok = sizes.max(axis=0), sizes.min(axis=0) >= least
    for i in np.flatnonzero(ok & (longer > PLACES)):
        out[i] = verify(xs[i], ys[i], least, percent)
    some = np.flatnonzero(ok & (longer <= PLACES))
    some = some[np.argsort(longer[some], kind="stable")]
    load = np.cumsum(2 * longer[some]) // CELLS
    for part in np.split(some, np.flatnonzero(np.diff(load)) + 1):
        if len(part):
            for i, found in zip(*_verify_alike([xs[i] for i in part], [ys[i] for i in part], least, percent)):
                out[part[i]] = found
    return out


def _verify_alike(xs: list[np.ndarray], ys: list[np.ndarray], least: int, percent: int) -> tuple[np.ndarray, list[list[tuple[int, int, int, int, float]]]]:
    """Pairs of runs of at most ``PLACES`` shingles that may have passages, and what ``verify`` gives for them."""
    sizes, lengths = (np.array([len(x) for x in side], np.int32) for side in (xs, ys))
    both = sizes + lengths
    edges = np.concatenate([[0], np.cumsum(both)])
    bits = np.uint64((2 * PLACES).bit_length())
    # One sort brings equal shingles of a pair together, in order of their places; those of the first run come first.
    key = np.concatenate([run for two in zip(xs, ys) for run in two]).astype(np.uint64)
    key <<= bits
    key += np.arange(len(key), dtype=np.uint64)
    key += np.repeat((np.arange(len(xs), dtype=np.uint64) << (bits + np.uint64(32))) - edges[:-1].astype(np.uint64), both)
    key.sort()
    at = (key & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int32)
    key >>= bits
    # Sorting keeps the places of a pair together, one pair after the other.
    size = np.repeat(sizes, both)
    mine = at < size
    begin = np.ones(len(key) + 1, bool)
    np.not_equal(key[1:], key[:-1], out=begin[1:-1])
    again = ~begin[:-1]
    group = np.cumsum(begin[:-1], dtype=np.int32) - np.int32(1)
    begin = np.flatnonzero(begin)
    in_x = mine[begin[:-1]]
    common = (in_x & ~mine[begin[1:] - 1])[group]
    hits = [np.add.reduceat(common & side, edges[:-1], dtype=np.int32) for side in (mine, ~mine)]
    # All that ``verify`` gives has three hits in four places on either side, and scores at least zero there.
    may = np.flatnonzero((4 * hits[0] >= 3 * least) & (4 * hits[1] >= 3 * least))
    if not len(may):
        return may, []
    number = np.where(in_x, at[begin[:-1]], -1)
    kept = np.zeros(len(xs), bool)
    kept[may] = True
    kept = np.repeat(kept, both)
    at, mine, common, again, size, group = (x[kept] for x in (at, mine, common, again, size, group))
    number = number[group]
    again[1:] &= mine[1:] == mine[:-1]
    at -= np.where(mine, 0, size)
    past = np.full(len(at), -1, np.int32)
    past[1:][again[1:]] = at[:-1][again[1:]]
    sizes, lengths, both = sizes[may], lengths[may], both[may]
    wide, long = int(sizes.max()), int(lengths.max())
    cell = np.repeat(np.arange(len(may)), both)
    x, y = np.flatnonzero(mine), np.flatnonzero(~mine)
    x_cell, y_cell = cell[x] * wide + at[x], cell[y] * long + at[y]

    def spread(cells: np.ndarray, values: np.ndarray, width: int, rest: int) -> np.ndarray:
        out = np.full(len(may) * width, rest, values.dtype)
        out[cells] = values
        return out.reshape(len(may), width)

    shared = spread(x_cell, common[x], wide, 0)
    step = np.where(shared, np.int32(1), np.int32(-3))
    step[np.arange(wide, dtype=np.int32) >= sizes[:, None]] = 0
    score = np.zeros((len(may), wide + 1), np.int32)
    np.cumsum(step, axis=1, out=score[:, 1:])
    fits = np.flatnonzero((score[:, least:] >= np.minimum.accumulate(score[:, : wide + 1 - least], axis=1)).any(axis=1))
    if not len(fits):
        return fits, []
    # A shingle's number is its first place in the first run.
    number[number < 0] = wide
    own, before = spread(x_cell, number[x], wide, wide), spread(x_cell, past[x], wide, -1)
    theirs, past = spread(y_cell, number[y], long, wide), spread(y_cell, past[y], long, -1)
    if len(fits) < len(may):
        shared, own, before, sizes, theirs, past, lengths = (v[fits] for v in (shared, own, before, sizes, theirs, past, lengths))
    return may[fits], _stretches_of(shared, own, before, sizes, theirs, past, lengths, wide, least, percent)


def _flat(lists: pa.ListArray) -> tuple[np.ndarray, list[np.ndarray]]:
    """Of lists of structs: the row of each struct, and the fields; a null list counts as empty."""
    sizes = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
    return np.repeat(np.arange(len(lists)), sizes), [x.to_numpy(zero_copy_only=False) for x in lists.flatten().flatten()]


#: Kinds of the packed columns of a run: run, id, at, whether one is open, how many.
_RUN = (np.uint64, np.int64, np.int32, np.uint8, np.int32)
#: Kinds of the packed columns of an open run: run, id, at.
_OPEN = (np.uint64, np.int64, np.int32)


def _begins(x: np.ndarray) -> np.ndarray:
    """Places where a new value begins."""
    return np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1]])) if len(x) else np.zeros(0, np.int64)


def _open_runs(rows: DataFrame, parts: int, functions: range, width: int, least: int) -> DataFrame:
    """From (id, text, met, covered): packed rows by part of all runs of the least length whose windows met.

    ``met`` holds windows (k, f, l, c, r), ``covered`` stretches (start, end) of words. Rows of kind 0
    tell the first of equal runs in a chunk, open or not, and their number; rows of kind 1 all open runs.
    """
    words = least + width - 1

    def runs(part: tokens.Slice, batch: pa.RecordBatch) -> list[np.ndarray]:
        w = tokens.words(part)
        run = tokens.shingle_hashes(w.hash, words) if len(w.hash) >= words else w.hash[:0]
        first, size = w.first[:-1], np.diff(w.first)
        row, (_, f, l, c, r) = _flat(batch.column(2))
        # The runs of a window start in [l, c] and end in [c, r].
        low, high = np.maximum(l, c - least + 1), np.minimum(c, r - least + 1) + 1
        own = (high <= size[row] - words + 1) & (low < high)
        hot = np.ones(len(w.hash), bool)
        for k in functions:
            some = own & (f == k)
            step = [np.bincount(first[row[some]] + x[some], minlength=len(w.hash) + 1) for x in (low, high)]
            hot &= np.cumsum(step[0] - step[1])[:-1] > 0
        # A run is open unless one covered stretch or several that touch hold all its words.
        row, spans = _flat(batch.column(3))
        step = [np.bincount(first[row] + np.minimum(x, size[row]), minlength=len(w.hash) + 1) for x in spans]
        bare = np.concatenate([[0], np.cumsum(np.cumsum(step[0] - step[1])[:-1] <= 0)])
        at = np.flatnonzero(hot)
        still = bare[at + words] > bare[at]
        row = np.searchsorted(first, at, side="right") - 1
        # Of equal runs in one document the first one and the open ones matter.
        order = np.lexsort((run[at], row))
        need = still.copy()
        need[order[np.union1d(_begins(run[at][order]), _begins(row[order]))]] = True
        at, still, row = at[need], still[need], row[need]
        return [run[at], batch.column(0).to_numpy()[row], at - first[row], still]

    def flush(held: list[list[np.ndarray]]) -> Iterator[pa.RecordBatch]:
        run, name, at, still = (np.concatenate(x) for x in zip(*held))

        def told(kind: int, cols: list[np.ndarray], kinds: tuple[type, ...]) -> pa.RecordBatch:
            packs = _pack_parts((cols[0] % np.uint64(parts)).astype(np.int64), parts, list(zip(cols, kinds)))
            return pa.RecordBatch.from_pydict({"kind": pa.array(np.full(len(packs["part"]), kind, np.int32)), **packs})

        yield told(1, [run[still], name[still], at[still]], _OPEN)
        order = _order(run, name, at)
        run, name, at, still = (x[order] for x in (run, name, at, still))
        first = _begins(run)
        still, times = np.maximum.reduceat(still, first), np.diff(np.append(first, len(run)))
        yield told(0, [run[first], name[first], at[first], still, times], _RUN)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        seen = 0
        for batch in batches:
            for part in tokens.slices(batch.column(1)):
                held.append(runs(part, batch.slice(part.row, len(part.bounds) - 1)))
                seen += len(held[-1][0])
                if seen >= CHUNK // 2:
                    yield from flush(held)
                    held, seen = [], 0
        if seen:
            yield from flush(held)

    return rows.mapInArrow(tokens.lean(scan), _PACKED)


def _later_runs(runs: DataFrame, words: int) -> DataFrame:
    """Open runs and the first equal one, (id, b, at, shift), ``shift`` places before; inside one document they do not overlap."""

    def one(group: pa.Table) -> pa.Table:
        packed = [group.column("packed").filter(pc.equal(group.column("kind"), kind)) for kind in (0, 1)]
        if not all(map(len, packed)):
            return pa.table([pa.array([], pa.int64())] * 4, names=["id", "b", "at", "shift"])
        run, name, at, still, times = _unpack_parts(packed[0], _RUN)
        order = _order(run, name, at)
        run, name, at, still, times = (x[order] for x in (run, name, at, still, times))
        first = _begins(run)
        first = first[(np.maximum.reduceat(still, first) > 0) & (np.add.reduceat(times.astype(np.int64), first) > 1)]
        run, b, b_at = run[first], name[first], at[first].astype(np.int64)
        again, name, at = _unpack_parts(packed[1], _OPEN)
        # An open run is the first one of a chunk or comes after it, so ``run`` lacks only those that stand once.
        i = np.searchsorted(run, again)
        ok = np.flatnonzero(np.append(run, np.uint64(0))[i] == again) if len(run) else np.zeros(0, np.int64)
        ok = ok[i[ok] < len(run)]
        name, at, b, b_at = name[ok], at[ok].astype(np.int64), b[i[ok]], b_at[i[ok]]
        ok = (name != b) | (at - b_at >= words)
        return pa.table([pa.array(x[ok]) for x in (name, b, at, at - b_at)], names=["id", "b", "at", "shift"])

    return runs.groupBy("part").applyInArrow(one, "id long, b long, at long, shift long")


def _held(collisions: DataFrame) -> DataFrame:
    """Rows (id, met): the windows (k, f, l, c, r) of each document that met others."""

    def one(group: pa.Table) -> pa.Table:
        k, name, f, c, before, after = _unpack_parts(group.column("packed"), _WINDOW)
        cols = [name, c, f.astype(np.int32), c - before, c + after, k.view(np.int64)]
        order = np.lexsort(cols[::-1])
        cols = [x[order] for x in cols]
        new = np.ones(len(order), bool)
        new[1:] = np.any([x[1:] != x[:-1] for x in cols], axis=0)
        name, c, f, l, r, k = (x[new] for x in cols)
        at = _begins(name)
        met = pa.StructArray.from_arrays([pa.array(x) for x in (k, f, l, c, r)], ["k", "f", "l", "c", "r"])
        return pa.table({"id": pa.array(name[at]), "met": pa.ListArray.from_arrays(pa.array(np.append(at, len(name)).astype(np.int32)), met)})

    return collisions.where("kind = 2").select("part", "packed").groupBy("part").applyInArrow(one, "id long, met array<struct<k: long, f: int, l: int, c: int, r: int>>")


def _exact_round(source: DataFrame, held: DataFrame, passages: DataFrame, stage: Stage, parts: int, width: int, least: int, functions: int) -> DataFrame:
    """Passages of words that repeat an earlier run exactly and that no row of ``passages`` covers."""
    used = range(min(EXACT, functions))
    early = F.filter("met", lambda w: w["f"] < len(used)).alias("met")
    met = held.select("id", early).where(F.size(F.array_distinct(F.col("met.f"))) == len(used))
    covered = passages.groupBy("id").agg(F.collect_list(F.struct("start", "end")).alias("covered"))
    met = stage.put(met.join(covered, "id", "left"), "met")
    # Only texts that are needed are shuffled.
    texts = source.join(few(met.select("id"), BROADCAST_IDS), "id", "left_semi")
    runs = stage.put(_open_runs(texts.join(met, "id").select("id", "text", "met", "covered"), parts, used, width, least), "runs")
    stage.drop(met)
    words = least + width - 1
    later, shift = _later_runs(runs, words), F.col("shift")
    # Neighbouring runs at one distance make a passage; inside one document it must not reach its source.
    later = later.select("id", "b", "at", "shift", F.when(F.col("id") == F.col("b"), F.floor(F.col("at") / (shift - words + 1))).otherwise(F.lit(0)).alias("piece")).distinct()
    isle = F.col("at") - F.row_number().over(Window.partitionBy("id", "b", "shift", "piece").orderBy("at"))
    out = later.withColumn("isle", isle).groupBy("id", "b", "shift", "piece", "isle").agg(F.min("at").alias("start"), (F.max("at") + words).alias("end"))
    out = out.select("id", "start", "end", F.col("b").alias("source_id"), (F.col("start") - F.col("shift")).alias("source_start"), (F.col("end") - F.col("shift")).alias("source_end"), F.lit(1.0).alias("similarity"))
    out = stage.put(out, "rest")
    stage.drop(runs)
    return out


_STRETCH = "kk long, id long, at int, to int, lo int, hi int, open boolean"
#: Kinds of the packed columns of a stretch: kk, id, at, to - at, at - lo, hi - to, open ones, all.
_KINDS = (np.uint64, np.int64, np.int32, np.int32, np.int32, np.int32, np.int32, np.int32)


def _twice_met(rows: DataFrame, parts: int, width: int, least: int) -> DataFrame:
    """From (id, met, covered): stretches that met under two functions, as (kk, id, at, to, lo, hi, open).

    ``kk`` names both shingles, at places ``at`` and ``to``, which can be smallest in one
    passage inside [lo, hi]. A stretch is open unless rows cover both shingles. They are
    packed by part; where a chunk holds more than ``PAIRED`` of one ``kk``, these come as rows
    of their own (part null), and the part gets their first one with the numbers.
    """
    far = 2 * least

    def stretches(batch: pa.RecordBatch) -> Iterator[list[np.ndarray]]:
        ids = batch.column(0).to_numpy()
        row, (k, f, l, c, r) = _flat(batch.column(1))
        # The places of all documents, one after the other.
        size = np.zeros(len(ids), np.int64)
        np.maximum.at(size, row, r)
        base = np.cumsum(np.concatenate([[0], size + width + 2]))
        l, c, r = (x + base[row] for x in (l, c, r))
        order = np.lexsort((f, c))
        row, k, f, l, c, r = row[order], k[order].view(np.uint64), f[order], l[order], c[order], r[order]
        own, spans = _flat(batch.column(2))
        start, end = (base[own] + np.minimum(x, size[own] + width + 1) for x in spans)
        step = np.bincount(start, minlength=base[-1]) - np.bincount(end, minlength=base[-1])
        bare = np.concatenate([[0], np.cumsum(np.cumsum(step) <= 0)])
        free = bare[c + width] > bare[c]
        low, high = np.searchsorted(c, np.maximum(l, c - far)), np.searchsorted(c, np.minimum(r, c + far), side="right")
        edges = np.concatenate([[0], np.cumsum(high - low)])
        at = 0
        while at < len(c):
            to = max(at + 1, int(np.searchsorted(edges, edges[at] + (1 << 20), side="right")) - 1)
            x = np.repeat(np.arange(at, to), (high - low)[at:to])
            y = np.arange(len(x)) - np.repeat(edges[at:to] - edges[at], (high - low)[at:to]) + low[x]
            ok = f[x] < f[y]
            x, y = x[ok], y[ok]
            lo, hi = np.maximum(l[x], l[y]), np.minimum(r[x], r[y])
            ok = (lo <= c[x]) & (c[x] <= hi) & (lo <= c[y]) & (c[y] <= hi) & (hi - lo + 1 >= least) & (abs(c[x] - c[y]) <= far)
            x, y, lo, hi = x[ok], y[ok], lo[ok], hi[ok]
            place, other = np.minimum(c[x], c[y]), np.maximum(c[x], c[y])
            zero = base[row[x]]
            lo, hi = np.maximum(lo, place - far), np.minimum(hi, other + far)
            yield [tokens.mix(tokens.mix(k[x]) + k[y]), ids[row[x]], *((v - zero).astype(np.int32) for v in (place, other, lo, hi)), free[x] | free[y]]
            at = to

    def flush(held: list[list[np.ndarray]]) -> Iterator[pa.RecordBatch]:
        kk, name, at, to, lo, hi, free = (np.concatenate(x) for x in zip(*held))
        order = np.argsort(kk, kind="stable")
        begins = _begins(kk[order])
        times = np.diff(np.append(begins, len(kk)))
        n, u = np.ones(len(kk), np.int32), free.astype(np.int32)
        stays = np.ones(len(kk), bool)
        if times.max() > PAIRED:
            hot = order[np.repeat(times > PAIRED, times)]
            hot = hot[np.lexsort((at[hot], name[hot], kk[hot]))]
            yield pa.RecordBatch.from_pydict({"part": pa.nulls(len(hot), pa.int32()), "packed": pa.nulls(len(hot), pa.binary()), "kk": pa.array(kk[hot].view(np.int64)), "id": pa.array(name[hot]), "at": pa.array(at[hot]), "to": pa.array(to[hot]), "lo": pa.array(lo[hot]), "hi": pa.array(hi[hot]), "open": pa.array(free[hot])})
            first = np.concatenate([[0], np.cumsum(times[times > PAIRED])])
            stays[hot] = False
            stays[hot[first[:-1]]] = True
            u[hot[first[:-1]]], n[hot[first[:-1]]] = np.add.reduceat(free[hot].astype(np.int32), first[:-1]), np.diff(first)
        kk, name, at, to, lo, hi, u, n = (x[stays] for x in (kk, name, at, to, lo, hi, u, n))
        packs = _pack_parts((kk % np.uint64(parts)).astype(np.int64), parts, list(zip((kk, name, at, to - at, at - lo, hi - to, u, n), _KINDS)))
        kinds = [pa.int64()] * 2 + [pa.int32()] * 4 + [pa.bool_()]
        nulls = {c.split()[0]: pa.nulls(len(packs["part"]), kind) for c, kind in zip(_STRETCH.split(", "), kinds)}
        yield pa.RecordBatch.from_pydict({**packs, **nulls})

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        seen = 0
        for batch in batches:
            for p in range(0, batch.num_rows, 1024):
                for cols in stretches(batch.slice(p, 1024)):
                    held.append(cols)
                    seen += len(cols[0])
                    if seen >= CHUNK // 2:
                        yield from flush(held)
                        held, seen = [], 0
        if seen:
            yield from flush(held)

    return rows.mapInArrow(tokens.lean(scan), f"part int, packed binary, {_STRETCH}")


_MEETING = "kind int, x long, y long, v1 int, v2 int, v3 int, v4 int, v5 int, v6 int, open boolean"


def _meetings(twice: DataFrame, width: int, least: int) -> DataFrame:
    """From packed stretches: pairs, members of crowds and names of crowds, in columns of ``_MEETING``.

    Kind 0: an open stretch of document x and an earlier one of y; v1 and v2 tell about where, then la, ra,
    lb, rb. Kind 1: member y of crowd x: at, to, lo, hi. Kind 2: the stretches of a chunk named x are of crowd y.
    """
    def told(kind: int, x: np.ndarray, y: np.ndarray, values: list[np.ndarray], free: np.ndarray | None = None) -> pa.Table:
        cols = [pa.array(np.full(len(x), kind, np.int32)), pa.array(x.astype(np.int64)), pa.array(y.astype(np.int64))]
        cols += [pa.array(v.astype(np.int32)) for v in values] + [pa.nulls(len(x), pa.int32())] * (6 - len(values))
        return pa.table([*cols, pa.nulls(len(x), pa.bool_()) if free is None else pa.array(free)], names=[c.split()[0] for c in _MEETING.split(", ")])

    def one(group: pa.Table) -> pa.Table:
        kk, name, at, to, lo, hi, u, n = _unpack_parts(group.column("packed"), _KINDS)
        order = _order(kk, name, at)
        kk, name, at, to, lo, hi, u, n = (x[order] for x in (kk, name, at, to, lo, hi, u, n))
        to, lo = at + to, at - lo
        hi = to + hi
        begins = _begins(kk)
        sizes = np.diff(np.append(begins, len(kk)))
        number = np.add.reduceat(n.astype(np.int64), begins)
        kept = (number > 1) & (np.add.reduceat(u.astype(np.int64), begins) > 0)
        # Crowds with the same first holder have most members in common: they meet once.
        crowd = tokens.mix(tokens.mix(name[begins].view(np.uint64)) + (at[begins] // (2 * least)).astype(np.uint64)).view(np.int64)
        large = np.repeat(kept & (number > PAIRED), sizes)
        crowd, single = np.repeat(crowd, sizes), n == 1
        m, h = np.flatnonzero(large & single), np.flatnonzero(large & ~single)
        h = h[np.unique(kk[h], return_index=True)[1]]
        out = [told(1, crowd[m], name[m], [at[m], to[m], lo[m], hi[m]], u[m] > 0), told(2, kk[h].view(np.int64), crowd[h], [])]
        later = np.flatnonzero(np.repeat(kept & (number <= PAIRED), sizes) & (u > 0))
        before = later - np.repeat(begins, sizes)[later]
        edges = np.concatenate([[0], np.cumsum(before)])
        p = 0
        while p < len(later):
            q = max(p + 1, int(np.searchsorted(edges, edges[p] + (1 << 20), side="right")) - 1)
            a = np.repeat(later[p:q], before[p:q])
            b = np.arange(len(a)) - np.repeat(edges[p:q] - edges[p], before[p:q]) + a - np.repeat(before[p:q], before[p:q])
            p = q
            ok = (name[b] < name[a]) | (at[b] + least <= at[a])
            a, b = a[ok], b[ok]
            # Inside one document both sides end at the middle, each pair of places by itself.
            same, middle = name[a] == name[b], (at[a] + at[b]) // 2 + 1
            la, rb, near = np.where(same, np.maximum(lo[a], middle), lo[a]), np.where(same, np.minimum(hi[b], middle - width), hi[b]), np.where(same, 1, 4 * least)
            i, j = at[a] // near, at[b] // near
            key = tokens.mix(tokens.mix(tokens.mix(name[a]) + name[b].view(np.uint64)) + (i.astype(np.uint64) << np.uint64(32)) + j.astype(np.uint64))
            order = np.argsort(key)
            key, a, b, i, j, la, rb = (x[order] for x in (key, a, b, i, j, la, rb))
            new = np.ones(len(key), bool)
            new[1:] = (key[1:] != key[:-1]) | (name[a[1:]] != name[a[:-1]]) | (name[b[1:]] != name[b[:-1]]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])
            new = np.flatnonzero(new)
            if len(new):
                la, ra, lb, rb = np.minimum.reduceat(la, new), np.maximum.reduceat(hi[a], new), np.minimum.reduceat(lo[b], new), np.maximum.reduceat(rb, new)
                out.append(told(0, name[a[new]], name[b[new]], [i[new], j[new], la, ra, lb, rb]))
        return pa.concat_tables(out)

    return twice.groupBy("part").applyInArrow(one, _MEETING)


def _visit(group: pa.Table, width: int, least: int, percent: int) -> list[tuple]:
    """Rows of passages: every visitor (side 1) looks at all earlier members (side 0) of its spots until rows cover these.

    Column ``bare``, if given, tells the words around a visitor that no row of earlier rounds covers (packed bits). A
    row that adds no word to earlier ones is left out, and members that can only give such rows are not looked at.
    """
    group = group.sort_by([(c, "ascending") for c in ("id", "at", "to", "lo", "side")])
    side, name, at, to, lo = (group.column(c).to_numpy() for c in ("side", "id", "at", "to", "lo"))
    runs = [np.frombuffer(x.as_buffer(), np.uint32) for x in group.column("near")]
    sizes = np.array([len(x) for x in runs])
    edges = np.concatenate([[0], np.cumsum(sizes)])
    codes_all = Codes(runs)
    runs = codes_all.runs
    code = np.concatenate(runs)
    # Shingles that stand once are shared with nobody.
    again = np.bincount(code) > 1
    code = np.where(again[code], (np.cumsum(again) - 1)[code], -1)
    visitors, members = np.flatnonzero(side == 1), np.flatnonzero(side == 0)
    single = np.array([codes_all.distinct(x) == len(x) for x in runs])
    spots = group.column("spots")
    left = {int(m): np.array(spots[int(m)].as_py(), np.int64).reshape(-1, 2) for m in visitors}
    bare = {int(m): np.ones(sizes[m] + width - 1, bool) for m in visitors}
    if "bare" in group.column_names:
        for m, free in zip(visitors, group.column("bare").take(pa.array(visitors))):
            bare[int(m)] = np.unpackbits(np.frombuffer(free.as_buffer(), np.uint8), count=len(bare[int(m)])).astype(bool)
    looked: dict[int, set[int]] = {int(m): set() for m in visitors}
    kept: dict[bytes, int] = {}
    same_run = [kept.setdefault(x.as_py(), len(kept)) for x in group.column("near")]
    del kept
    rows: list[tuple] = []

    def codes(some: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        own = np.concatenate([code[edges[i] : edges[i + 1]] for i in some])
        return np.repeat(np.arange(len(some)), sizes[some]), own, np.unique(own[own >= 0])

    def grid(row: np.ndarray, own: np.ndarray, used: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Counts of the used codes by row, and the column of every place; the last one is for the others."""
        column = np.searchsorted(used, own)
        column[np.append(used, -2)[column] != own] = len(used)
        out = np.bincount(row * (len(used) + 1) + column, minlength=n * (len(used) + 1)).astype(np.float32).reshape(n, -1)
        out[:, -1] = 0
        return out, column

    def touching(m: int) -> np.ndarray:
        """Places of a visitor's run whose shingle holds a word that no row covers yet."""
        sums = np.concatenate([[0], np.cumsum(bare[m])])
        return sums[width:] > sums[:-width]

    for q in range(0, len(members), 512):
        others = members[q : q + 512]
        row_q, own_q, used_q = codes(others)
        open_ones = np.array([m for m in visitors if len(left[int(m)])], np.int64)
        for p in range(0, len(open_ones), 256):
            some = open_ones[p : p + 256]
            row, own, used = codes(some)
            used = np.intersect1d(used, used_q, assume_unique=True)
            mine, column = grid(row, own, used, len(some))
            theirs = np.minimum(grid(row_q, own_q, used, len(others))[0], 1)
            hits = mine @ theirs.T
            theirs = theirs > 0
            # Sides of the least length without repeated shingles share at least 6 in 7 of it.
            plain = single[some][:, None] & single[others][None, :]
            ok = np.where(plain, 7 * hits >= 6 * least, 4 * hits >= 3 * least)
            ok &= (name[others][None, :] < name[some][:, None]) | ((name[others][None, :] == name[some][:, None]) & (at[others][None, :] + least <= to[some][:, None]))
            ends = np.concatenate([[0], np.cumsum(sizes[some])])
            for i in np.flatnonzero(ok.any(axis=1)):
                m, best = int(some[i]), np.flatnonzero(ok[i])
                # Holders of both shingles of an open spot.
                spot = column[ends[i] : ends[i + 1]][left[m] - lo[m]]
                best = best[(theirs[best[:, None], spot[:, 0]] & theirs[best[:, None], spot[:, 1]]).any(axis=1)]
                if not len(best):
                    continue
                same = theirs[best[:, None], column[ends[i] : ends[i + 1]]]
                new = touching(m)
                # Only a stretch of the least length with three quarters of hits can be a passage; if it is
                # plain, 3 * (united - shared) <= shared with ``least`` on the other side asks for more.
                for miss, asked, free in ((3, 0, False), (0.75, 0.75 * least, True)):
                    score = np.zeros((len(best), same.shape[1] + 1), np.float32)
                    np.cumsum(np.where(same, np.float32(1), np.float32(-miss)), axis=1, out=score[:, 1:])
                    low, high = np.minimum.accumulate(score, axis=1), np.maximum.accumulate(score[:, ::-1], axis=1)[:, ::-1]
                    fits = (score[:, least:] - low[:, :-least] >= asked).any(axis=1) if score.shape[1] > least else np.zeros(len(best), bool)
                    # Places that such a stretch may hold; one of them must touch a word that no row covers.
                    reach = high[:, 1:] - low[:, :-1] >= asked
                    if free:
                        reach = np.where(plain[i, best][:, None], reach, within)
                        fits |= ~plain[i, best]
                    fits &= (reach & new).any(axis=1)
                    within = reach[fits]
                    best, same = best[fits], same[fits]
                order = np.argsort(-hits[i, best], kind="stable")
                best, within, step = best[order], within[order], TOGETHER[0]
                spots_at = column[ends[i] : ends[i + 1]]

                def useful(js: np.ndarray, reach: np.ndarray) -> np.ndarray:
                    """Members that hold both shingles of an open spot and can give a row for a word that no row covers."""
                    spot = spots_at[left[m] - lo[m]]
                    return (reach & new).any(axis=1) & (theirs[js[:, None], spot[:, 0]] & theirs[js[:, None], spot[:, 1]]).any(axis=1)

                while len(best) and len(left[m]):
                    js, reach, best, within = best[:step], within[:step], best[step:], within[step:]
                    step = min(8 * step, TOGETHER[1])
                    may = useful(js, reach)
                    js, reach = js[may], reach[may]
                    # Of equal runs one gives all rows that the others would give.
                    fresh = {}
                    for n in others[js].tolist():
                        if name[m] != name[n] and same_run[n] not in looked[m] and min(sizes[m], sizes[n]) >= least:
                            fresh.setdefault(same_run[n], n)
                    found = dict(zip(fresh.values(), verify_many(codes_all, m, list(fresh.values()), least, percent, new, left[m] - lo[m]) if fresh else []))
                    still = np.ones(len(js), bool)
                    for k, n in enumerate(others[js].tolist()):
                        if not still[k]:
                            continue
                        x0 = int(lo[m])
                        if name[m] == name[n]:
                            middle = int(at[m] + at[n]) // 2 + 1
                            x0 = max(x0, middle)
                            x, y = runs[m][x0 - lo[m] :], runs[n][: max(middle - width - int(lo[n]) + 1, 0)]
                            passages = verify(x, y, least, percent, codes_all) if min(len(x), len(y)) >= least else []
                        else:
                            looked[m].add(same_run[n])
                            passages = found.get(n, [])
                        changed = False
                        for s, e, t, u, sim in passages:
                            own = bare[m][x0 - lo[m] + s : x0 - lo[m] + e + width - 1]
                            outside = (left[m][:, 0] < x0 + s) | (left[m][:, 1] >= x0 + e)
                            if not outside.all():
                                left[m], changed = left[m][outside], True
                            if own.any():
                                own[:], changed = False, True
                                rows.append((int(name[m]), x0 + s, x0 + e + width - 1, int(name[n]), int(lo[n]) + t, int(lo[n]) + u + width - 1, sim))
                        if changed:
                            new = touching(m)
                            still = useful(js, reach)
    return rows


def repeated_passages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, least_words: int = LEAST_WORDS, functions: int = FUNCTIONS, need: int = NEED, percent: int = PERCENT) -> DataFrame:
    """Rows (id, start, end, source_id, source_start, source_end, similarity, exact_copy).

    Words [start, end) of document ``id`` repeat words [source_start, source_end) of
    ``source_id``, an earlier document (smaller id) or an earlier place of the same one.
    A passage with many holders gives each of them a row to an earlier holder, not all
    pairs. A text equal to an earlier one gives one row over its whole length, with
    exact_copy true, if it has ``least_words``. Ids are integers; rows with a null id and
    texts that are null or shorter than ``least_words`` give no rows. Rows that repeat an
    id with the same text count once.
    """
    spark = docs.sparkSession
    ship(spark)
    stage = Stage(spark, "passages")
    least = least_words - width + 1
    source = docs.where(docs[id_col].isNotNull()).select(docs[id_col].cast("long").alias("id"), docs[text_col].cast("string").alias("text"))

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, sizes = [], []
            for part in tokens.slices(batch.column(1)):
                w = tokens.words(part)
                sizes += np.diff(w.first).tolist()
                keys += [hashlib.blake2b(w.hash[p:q].tobytes(), digest_size=16).digest() for p, q in zip(w.first[:-1], w.first[1:])]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.binary()), pa.array(sizes, pa.int64())], names=["id", "key", "n"])

    base = stage.put(source.mapInArrow(tokens.lean(digest), "id long, key binary, n long"), "base")
    firsts = base.where(F.col("n") >= least_words).groupBy("key").agg(F.min("id").alias("first"), F.max("n").alias("n"))
    firsts = stage.put(firsts, "firsts")
    copies = stage.put(base.select("id", "key").join(firsts, "key").where("id != first").select("id", "first", "n").distinct(), "copies")
    skip = copies.select("id").join(firsts.select(F.col("first").alias("id")), "id", "left_anti").distinct()
    skip = F.broadcast(skip) if copies.count() <= BROADCAST_IDS else skip
    repeats = base.groupBy("id").count().where("count > 1").limit(1).count() > 0
    total = firsts.agg(F.sum("n").alias("n")).first()["n"] or 0
    parts = max(16, int(total * functions * 2 / least / PART_WINDOWS))
    windows = stage.put(_windows(source.join(skip, "id", "left_anti"), parts, width, least, functions), "windows", by="kind")
    collisions = stage.put(_met(windows, parts), "collisions", by="kind")
    met = windows.unionByName(collisions)

    meets = stage.put(_regions(met, need), "meets")
    inside = meets.where("b is null").select(F.col("a").alias("id"), "met")
    regions = stage.put(meets.where("b is not null").drop("met"), "regions")
    held = stage.put(_held(met), "held")
    stage.drop(collisions)
    stage.drop(windows)
    names = ["id", "start", "end", "source_id", "source_start", "source_end", "similarity"]
    shape = "id long, start long, end long, source_id long, source_start long, source_end long, similarity double"

    def told(rows: list[tuple]) -> pa.RecordBatch:
        cols = list(zip(*rows)) if rows else [[]] * 7
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, [pa.int64()] * 6 + [pa.float64()])], names=names)

    def shingled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(_shingles_of(batch.column(1), width), pa.binary())], names=["id", "run"])

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b, la, lb = (batch.column(i).to_numpy() for i in range(4))
            runs = [[np.frombuffer(x.as_buffer(), "<u4") for x in batch.column(i)] for i in (4, 5)]
            found = enumerate(verify_pairs(*runs, least, percent))
            yield told([(a[i], la[i] + s, la[i] + e + width - 1, b[i], lb[i] + t, lb[i] + u + width - 1, sim) for i, rows in found for s, e, t, u, sim in rows])

    def judge_inside(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            runs = [np.frombuffer(x.as_buffer(), "<u4") for x in batch.column(1)]
            bare, left, rows = [np.ones(len(x) + width - 1, bool) for x in runs], [], []
            for met in batch.column(2):
                la, ra, lb, rb, ca, cb = (met.values.field(k).to_numpy() for k in range(6))
                # The halves before and after the middle must not overlap.
                middle = (ca + cb) // 2 + 1
                low, high, until = np.maximum(la, middle), ra + 1, np.minimum(rb + 1, middle - width + 1)
                sides = np.stack([low, high, lb, until])[:, (high - low >= least) & (until - lb >= least)]
                sides = sides[:, np.lexsort((*sides[::-1], sides[0] - sides[1]))]
                new = np.ones(sides.shape[1], bool)
                new[1:] = (sides[:, 1:] != sides[:, :-1]).any(axis=0)
                left.append(sides[:, new])
            todo, step = np.arange(len(runs)), INSIDE
            while len(todo):
                # The next meetings of every document whose later side is not covered; those that turn out covered give nothing.
                asked = [(i, *x) for i in todo for x in left[i][:, :step].T.tolist()]
                found = verify_pairs([runs[i][x0:x1] for i, x0, x1, _, _ in asked], [runs[i][y0:y1] for i, _, _, y0, y1 in asked], least, percent)
                for (i, x0, x1, y0, _), passages in zip(asked, found):
                    if passages and bare[i][x0 : x1 + width - 1].any():
                        for s, e, t, u, sim in passages:
                            rows.append((batch.column(0)[i].as_py(), x0 + s, x0 + e + width - 1, batch.column(0)[i].as_py(), y0 + t, y0 + u + width - 1, sim))
                            bare[i][x0 + s : x0 + e + width - 1] = False
                for i in todo:
                    sums, rest = np.concatenate([[0], np.cumsum(bare[i])]), left[i][:, step:]
                    left[i] = rest[:, sums[rest[1] + width - 1] > sums[rest[0]]]
                todo, step = todo[[left[i].shape[1] > 0 for i in todo]], 2 * step
            yield told(rows)

    def side(name: str, low: str, high: str):
        """The shingles [low, high] of a run, four bytes each."""
        return F.substring("run", F.col(low) * 4 + 1, (F.col(high) - F.col(low) + 1) * 4).alias(name)

    def compared(regions: DataFrame, runs: DataFrame, name: str) -> tuple[DataFrame, DataFrame]:
        """Passages of the regions, and the staged table that they read beside the runs."""
        sided = runs.join(regions, F.col("id") == F.col("b")).select("a", "b", "la", "ra", "lb", side("other", "lb", "rb"))
        sided = stage.put(sided, name)
        judged = sided.join(runs, F.col("id") == F.col("a")).select("a", "b", "la", "lb", side("own", "la", "ra"), "other")
        return judged.mapInArrow(tokens.lean(judge), shape), sided

    def runs_of(wanted: DataFrame, name: str) -> DataFrame:
        """Shingles of some documents, staged; a text that repeats its id counts once."""
        texts = source.join(few(wanted, BROADCAST_IDS), "id", "left_semi").join(skip, "id", "left_anti")
        runs = texts.mapInArrow(tokens.lean(shingled), "id long, run binary")
        return stage.put(runs.distinct() if repeats else runs, name)

    wanted = regions.select(F.col("a").alias("id")).unionAll(regions.select(F.col("b").alias("id"))).unionAll(inside.select("id"))
    wanted = stage.put(wanted.distinct(), "wanted")
    texts = runs_of(wanted, "texts")
    alone = texts.join(inside, "id").select("id", "run", "met")
    passages, sided = compared(regions, texts, "sided")
    passages = passages.unionAll(alone.mapInArrow(tokens.lean(judge_inside), shape))
    passages = stage.put(passages.distinct(), "passages")
    stage.drop(sided, texts, meets)
    rest = _exact_round(source.join(skip, "id", "left_anti"), held, passages, stage, max(16, total // PART_WINDOWS), width, least, functions)
    passages = passages.unionAll(rest)

    # All holders of two shingles of a stretch that no row covers yet.
    covered = passages.groupBy("id").agg(F.collect_list(F.struct("start", "end")).alias("covered"))
    number = held.agg(F.sum(F.size("met")).alias("n")).first()["n"] or 0
    parts = max(16, number * functions // 2 // PART_WINDOWS)
    twice = stage.put(_twice_met(held.join(covered, "id", "left").select("id", "met", "covered"), parts, width, least), "twice")
    stage.drop(held)
    both = stage.put(_meetings(twice.where("part is not null").select("part", "packed"), width, least), "both")
    named = both.where("kind = 2").select(F.col("x").alias("kk"), F.col("y").alias("crowd"))
    hot = twice.where("part is null").join(named, "kk").select("crowd", "id", "at", "to", "lo", "hi", "open")
    member = both.where("kind = 1").select(F.col("x").alias("crowd"), F.col("y").alias("id"), F.col("v1").alias("at"), F.col("v2").alias("to"), F.col("v3").alias("lo"), F.col("v4").alias("hi"), "open").unionAll(hot)
    member = member.groupBy("crowd", "id", F.floor(F.col("at") / (2 * least)).alias("piece"))
    member = member.agg(F.min("at").alias("at"), F.max("to").alias("to"), F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.bool_or("open").alias("open"), F.flatten(F.collect_set(F.when(F.col("open"), F.array("at", "to")))).alias("spots"))
    member = members = stage.put(member, "members")
    stage.drop(twice)
    pairs = both.where("kind = 0").groupBy(F.col("x").alias("a"), F.col("y").alias("b"), "v1", "v2").agg(F.min("v3").alias("la"), F.max("v4").alias("ra"), F.min("v5").alias("lb"), F.max("v6").alias("rb"))
    pairs = pairs.where((F.col("ra") - F.col("la") >= least - 1) & (F.col("rb") - F.col("lb") >= least - 1)).drop("v1", "v2")
    known = regions.select("a", "b", *[F.col(c).alias(f"_{c}") for c in ("la", "ra", "lb", "rb")])
    within = (pairs.a == known.a) & (pairs.b == known.b) & (F.col("_la") <= F.col("la")) & (F.col("ra") <= F.col("_ra")) & (F.col("_lb") <= F.col("lb")) & (F.col("rb") <= F.col("_rb"))
    pairs = stage.put(pairs.join(known, within, "left_anti"), "pairs")
    wanted = pairs.select(F.col("a").alias("id")).unionAll(pairs.select(F.col("b").alias("id"))).distinct()
    wanted = stage.put(wanted, "wanted-again")
    texts = runs_of(wanted, "texts-again")
    more, sided = compared(pairs, texts, "sided-again")

    stage.drop(both)
    crowds = member.groupBy("crowd").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"), F.ceil(F.count_if("open") / BLOCK).cast("int").alias("visits"))
    crowds = stage.put(crowds.where("visits > 0"), "crowds")
    member = member.join(crowds, "crowd")
    fields = {"crowd": pa.int64(), "at": pa.int32(), "to": pa.int32(), "open": pa.bool_(), "blocks": pa.int32(), "visits": pa.int32(), "spots": pa.list_(pa.int32())}
    member = member.groupBy("id").agg(F.collect_list(F.struct("lo", "hi", *fields)).alias("places")).join(covered, "id", "left")

    def around(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, spans = _flat(batch.column(3))
            edges = np.searchsorted(row, np.arange(batch.num_rows + 1))
            for i, run in enumerate(_shingles_of(batch.column(1), width)):
                run, places = np.frombuffer(run, "<u4"), batch.column(2)[i].values
                free = np.ones(len(run) + width - 1, bool)
                for start, end in zip(*(x[edges[i] : edges[i + 1]].tolist() for x in spans)):
                    free[start:end] = False
                at, to, low, high = (places.field(c).to_numpy() for c in ("at", "to", "lo", "hi"))
                low, high = np.maximum(low, at - least + 1), np.minimum(high, to + least - 1)
                near = [run[p : q + 1].tobytes() for p, q in zip(low, high)]
                bits = [np.packbits(free[p : q + width]).tobytes() if o else None for p, q, o in zip(low, high, places.field("open").to_pylist())]
                rest = [pa.array(bits, pa.binary()), *(places.field(c).cast(k) for c, k in fields.items())]
                yield pa.RecordBatch.from_arrays([pa.array([batch.column(0)[i].as_py()] * len(at), pa.int64()), pa.array(low.astype(np.int32)), pa.array(near, pa.binary()), *rest], names=["id", "lo", "near", "bare", *fields])

    wanted = stage.put(members.select("id").distinct(), "wanted-members")
    needed = source.join(few(wanted, BROADCAST_IDS), "id", "left_semi").join(skip, "id", "left_anti")
    member = needed.join(member, "id")
    member = (member.dropDuplicates(["id", "text"]) if repeats else member).select("id", "text", "places", "covered")
    member = member.mapInArrow(tokens.lean(around), "id long, lo int, near binary, bare binary, crowd long, at int, to int, open boolean, blocks int, visits int, spots array<int>")
    draw = F.xxhash64("id", "at", "to")
    stays = F.transform(F.sequence(F.lit(0), F.col("visits") - 1), lambda j: F.struct(F.pmod(draw, F.col("blocks")).cast("int").alias("i"), j.alias("j"), F.lit(0).alias("side")))
    goes = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda i: F.struct(i.alias("i"), F.pmod(draw, F.col("visits")).cast("int").alias("j"), F.lit(1).alias("side")))
    dealt = member.withColumn("deal", F.explode(F.when(F.col("open"), F.concat(stays, goes)).otherwise(stays))).select("crowd", "deal.*", "id", "at", "to", "lo", "near", F.when(F.col("deal.side") == 1, F.col("bare")).alias("bare"), "spots")

    def visited(group: pa.Table) -> pa.Table:
        return pa.Table.from_batches([told(_visit(group, width, least, percent))])

    # The time of a block does not follow its bytes: a number of partitions by blocks keeps them from being read by one task.
    blocks = crowds.agg(F.sum(F.col("blocks") * F.col("visits")).alias("n")).first()["n"] or 0
    dealt = dealt.repartition(min(max(1, blocks // VISITS_IN_TASK), 100_000), "crowd", "i", "j")
    more = more.unionAll(dealt.groupBy("crowd", "i", "j").applyInArrow(visited, shape))
    more = stage.put(more.distinct(), "more")
    stage.drop(sided, texts, members, pairs, regions)
    passages = passages.unionAll(more).distinct().withColumn("exact_copy", F.lit(False))
    zero = F.lit(0).cast("long")
    whole = copies.select("id", zero.alias("start"), F.col("n").alias("end"), F.col("first").alias("source_id"), zero.alias("source_start"), F.col("n").alias("source_end"), F.lit(1.0).alias("similarity"), F.lit(True).alias("exact_copy"))
    return passages.unionAll(whole).withColumnRenamed("id", id_col).withColumnRenamed("source_id", f"source_{id_col}")


def op6_passages(spark, sf_dir: str) -> DataFrame:
    """Repeated passages of all ``documents``."""
    return repeated_passages(table(spark, sf_dir, "documents"))
