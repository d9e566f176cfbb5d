"""Language-model scores from a log-frequency Bloom filter of n-gram counts.

Texts become one stream: a table with a row per chunk of some million tokens, holding the
chunk's vocabulary (sorted word hashes) and its tokens as codes into it. Everything else is
done on that stream; the texts are read once.

Words. Each chunk adds up its own word counts, cuts them by the leading bits of the hash
into parts, and sends every part one packed row. A part adds up exact counts and answers
each chunk with the counts of the words it asked for. The base score and the unigram share
of the model come from these exact answers, only bigrams from the filter.

Bigrams go to the part of their first word. A first word with more than a part's share of
tokens is hot: its bigrams are dealt over 2**width parts by their own hash, so no part grows
with one word. At most 2**18 words can be hot, which bounds what is broadcast for them. A
part adds up exact bigram counts and builds its block of the filter: an n-gram with count c
is inserted at levels 1 to 1 + floor(log c to base 1.5). To read a count, level after level
is probed until a probe fails; a level stands for the geometric mean of its counts.

The part then reads all its bigrams back from its block and adds up what it reads for each
first word: that sum, sent to the chunks like the word counts, divides every reading. So
quantisation and readings that are a level too high cancel out, and only absent bigrams that
read as present add false mass. The first level has so many probes (log2 of 4000 times the
vocabulary, 24 at least) that all of them together are expected to add a 4000th of one
count to a first word: the probabilities after each word add up to one. Probes go four at a
time: four bits of one 64-bit word, all words of an n-gram in one page of 32 KB.

Scoring. Blocks are broadcast in shards of at most ``SHARD_BYTES``; with more blocks than
fit, the stream is passed over once for each shard, so what is broadcast has a fixed bound
at any size. The probability of a word after another one is
``a * read(pair) / sum of reads + (1 - a) * p(word)``, p being the add-half unigram
probability (all unknown words together are one word); ``a`` depends on the first word's
count (five classes; 0 for a first word never seen) and is the best of a grid by the
leave-one-out likelihood of all training tokens.
"""

from __future__ import annotations

import copy
import functools
import zlib
from collections.abc import Iterator
from functools import reduce
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.llm import tokens
from linkmesh.llm.common import table
from linkmesh.shipping import ship
from linkmesh.staging import Stage

CHUNK_TOKENS = 1 << 20
#: Tokens of a chunk that are scored at a time.
SLICE = 1 << 17
#: N-grams that are probed at a time.
PIECE = 1 << 17
PART_TOKENS = 1 << 20
#: At most 2**HOT_BITS words have more than their share of tokens.
HOT_BITS = 18
SHARD_BYTES = 1 << 26
BASE = 1.5
#: Words of 64 bits in a page of the filter.
PAGE_WORDS = 4096
#: Probes of the first level, at least, and of the others; four bits of one word at a time.
PROBES = (24, 8)
#: Kinds of answers to a chunk.
COUNTS, SUMS, LEVELS = range(3)
END = np.uint64(0x9D8F3A1C5B7E2461)
BEGIN = np.uint64(0x3C6EF372FE94F82B)
GRID = np.array([0.0, 0.05, 0.2, 0.45, 0.7, 0.9])
CLASSES = np.array([1, 2, 4, 16, 256])


def _pack(x: np.ndarray) -> bytes:
    """Compressed bytes of an array, its byte planes apart."""
    planes = x.view(np.uint8).reshape(len(x), x.itemsize).T
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(planes).tobytes())


def _unpack(b: bytes, kind: type) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(b), np.uint8)
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(planes.reshape(size, -1).T).view(kind).ravel()


def pair_hash(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    return tokens.mix(first * np.uint64(0x2545F4914F6CDD1D) + second)


def _lead(x: np.ndarray, part_bits: int) -> np.ndarray:
    return (x >> np.uint64(64 - part_bits)).astype(np.int64) if part_bits else np.zeros(len(x), np.int64)


def levels_of(counts: np.ndarray) -> np.ndarray:
    """Level of a count (1 and up); 0 for 0."""
    return np.where(counts > 0, 1 + np.floor(np.log(np.maximum(counts, 1)) / np.log(BASE) + 1e-9), 0).astype(np.int64)


def level_counts(most: int = 128) -> np.ndarray:
    """The count that each level stands for, in hundredths: whole numbers add up alike in any order."""
    edges = np.ceil(BASE ** np.arange(most) - 1e-9)
    tops = np.maximum(np.ceil(BASE ** np.arange(1, most + 1) - 1e-9) - 1, edges)
    return np.concatenate([[0.0], np.rint(100 * np.sqrt(edges * tops))])


@functools.lru_cache(maxsize=None)
def _masks() -> np.ndarray:
    """Words of 64 bits with four bits set, 4096 of them, all from one rule."""
    out, n = np.zeros(4096, np.uint64), np.arange(4096, dtype=np.uint64)
    order = np.argsort(tokens.mix(n[:, None] * np.uint64(64) + np.arange(64, dtype=np.uint64)), axis=1)
    for k in range(4):
        out |= np.uint64(1) << order[:, k].astype(np.uint64)
    return out


def _block_words(need: int) -> int:
    """Words of a block for at least ``need`` bits: a whole number of pages that divide it evenly."""
    need = max(1, -(-need // 64))
    pages = max(1, need // PAGE_WORDS)
    while True:
        words = pages * -(-need // pages)
        if max(1, words // PAGE_WORDS) == pages:
            return words
        pages += 1


class _Spots:
    """Words and masks of n-grams, four probes at a time.

    All words of an n-gram lie in one page of its block, so that probes stay in a near cache
    once the n-grams are in the order of ``base``.
    """

    def __init__(self, grams: np.ndarray, words: np.ndarray | int, start: np.ndarray | int = 0):
        words = np.broadcast_to(np.asarray(words, np.int64), grams.shape)
        pages = np.maximum(1, words // PAGE_WORDS)
        self.grams, self.words = grams, (words // pages).astype(np.uint64)
        page = ((tokens.mix(grams + np.uint64(0x8EBC6AF09C88C6E3)) >> np.uint64(32)) * pages.astype(np.uint64)) >> np.uint64(32)
        self.base = page * self.words + np.asarray(start, np.uint64)

    def begin(self, level: int) -> None:
        self.at = tokens.mix(self.grams ^ np.uint64((level + 1) * 0xD6E8FEB86659FD93 % (1 << 64)))
        self.step = tokens.mix(self.at + np.uint64(0xA0761D6478BD642F)) | np.uint64(1)

    def next(self) -> tuple[np.ndarray, np.ndarray]:
        self.at += self.step
        place = self.at >> np.uint64(40)
        place *= self.words
        place >>= np.uint64(24)
        place += self.base
        return place.view(np.int64), _masks()[((self.at >> np.uint64(28)) & np.uint64(4095)).view(np.int64)]

    def keep(self, hit: np.ndarray, begun: bool = True) -> None:
        self.grams, self.words, self.base = self.grams[hit], self.words[hit], self.base[hit]
        if begun:
            self.at, self.step = self.at[hit], self.step[hit]


def build_block(grams: np.ndarray, counts: np.ndarray, probes: tuple[int, int] | None = None) -> np.ndarray:
    """Bit array (bytes) of the n-grams of one part."""
    probes = probes or PROBES
    level = levels_of(counts)
    total = len(grams) * probes[0] + int(np.maximum(level - 1, 0).sum()) * probes[1]
    block = np.zeros(_block_words(int(np.ceil(total / np.log(2)))), np.uint64)
    for low in range(0, len(grams), PIECE):
        spots, own = _Spots(grams[low : low + PIECE], len(block)), level[low : low + PIECE]
        order = np.argsort(spots.base)
        spots.keep(order, False)
        own = own[order]
        for at in range(1, int(own.max(initial=0)) + 1):
            spots.keep(own >= at, False)
            own = own[own >= at]
            spots.begin(at)
            for _ in range(probes[at > 1] // 4):
                place, mask = spots.next()
                while len(place):  # of masks for one word a store keeps the last; the others are stored again
                    block[place] |= mask
                    left = block[place] & mask != mask
                    place, mask = place[left], mask[left]
    return block.view(np.uint8)


class Shard(NamedTuple):
    """Blocks of consecutive parts: their bytes, and for each part its byte offset and bit length (0: not here)."""

    data: np.ndarray
    offset: np.ndarray
    bits: np.ndarray


def probe_levels(grams: np.ndarray, shard: Shard, part_bits: int, part: np.ndarray | None = None, probes: tuple[int, int] | None = None, held: np.ndarray | None = None) -> np.ndarray:
    """Level found for each n-gram; 0 where absent or in another shard. Parts go by the leading bits if not given.

    ``held``: levels that are known to be in the shard and need no probes.
    """
    out = np.zeros(len(grams), np.uint8)
    for low in range(0, len(grams), PIECE):  # pieces bound the memory of the probes
        some = slice(low, low + PIECE)
        own = _lead(grams[some], part_bits) if part is None else part[some]
        out[some] = _probe_piece(grams[some], shard, own, probes or PROBES, None if held is None else held[some])
    return out


def _probe_piece(grams: np.ndarray, shard: Shard, part: np.ndarray, probes: tuple[int, int], held: np.ndarray | None) -> np.ndarray:
    out = np.zeros(len(grams), np.uint8)
    if held is not None:
        out[:] = held
    waiting = np.flatnonzero(shard.bits[part] > 0)
    own = part[waiting]
    spots = _Spots(grams[waiting], shard.bits[own] // 64, shard.offset[own] // 8)
    order = np.argsort(spots.base)
    waiting, data = waiting[order], shard.data.view(np.uint64)
    spots.keep(order, False)
    at = 0
    while len(waiting) and at < 120:
        at += 1
        known = out[waiting]
        alive, here = waiting[known == at - 1], spots
        if held is not None:
            here = copy.copy(spots)
            here.keep(known == at - 1, False)
        here.begin(at)
        for _ in range(probes[at > 1] // 4):
            place, mask = here.next()
            hit = data[place] & mask == mask
            if not hit.all():
                alive = alive[hit]
                here.keep(hit)
        out[alive] = at
        if held is None:
            waiting = alive
        else:
            stays = out[waiting] >= at
            waiting = waiting[stays]
            spots.keep(stays, False)
    return out


class Hot(NamedTuple):
    """Sorted hashes of first words with more than a part's share, over how many parts (log2) each is dealt, and their sums of readings."""

    words: np.ndarray
    width: np.ndarray
    sums: np.ndarray


def _find(hot: Hot, firsts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Width of each first word (0 if it is not hot), and its place among the hot ones (-1 if not)."""
    if not len(hot.words):
        return np.zeros(len(firsts), np.int64), np.full(len(firsts), -1)
    at = np.minimum(np.searchsorted(hot.words, firsts), len(hot.words) - 1)
    known = hot.words[at] == firsts
    return np.where(known, hot.width[at], 0), np.where(known, at, -1)


def _parts_of(firsts: np.ndarray, width: np.ndarray, grams: np.ndarray, part_bits: int) -> np.ndarray:
    """Part of each bigram: that of its first word, moved on by its own hash if the word is hot."""
    salt = grams.astype(np.int64) & ((1 << width) - 1)
    return (_lead(firsts, part_bits) + salt) & ((1 << part_bits) - 1)


def token_stream(docs: DataFrame, modulus: int, test_rest: int) -> DataFrame:
    """(chunk, ids, sizes, held, vocab, codes) of documents (id, text).

    held: the crc32 of the id as text leaves ``test_rest``; a null id counts as empty text.
    Chunk numbers are unique once the result is written.
    """
    ship(docs.sparkSession)
    kind = docs.schema["id"].dataType.simpleString()

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        base = (TaskContext.get().partitionId() + 1) << 24
        ids, sizes, runs, n = [], [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal base
            base += 1
            hashes = np.concatenate(runs)
            vocab, codes = np.unique(hashes, return_inverse=True)
            held = [zlib.crc32(b"" if i is None else str(i).encode()) % modulus == test_rest for i in ids]
            return pa.RecordBatch.from_arrays(
                [pa.array([base], pa.int64()), pa.array([ids], pa.list_(id_type)), pa.array([sizes], pa.list_(pa.int32())), pa.array([held], pa.list_(pa.bool_())), pa.array([vocab.tobytes()], pa.binary()), pa.array([_pack(codes.astype(np.int32))], pa.binary())],
                names=["chunk", "ids", "sizes", "held", "vocab", "codes"],
            )

        for batch in batches:
            id_type = batch.schema.field(0).type
            names = batch.column(0).to_pylist()
            for part in tokens.slices(batch.column(1)):
                w = tokens.words(part)
                count = len(part.bounds) - 1
                run = np.insert(w.hash, w.first[1:], END)
                ids += names[part.row : part.row + count]
                sizes += (np.diff(w.first) + 1).tolist()
                runs.append(run)
                n += len(run)
                if n >= CHUNK_TOKENS:
                    yield flush()
                    ids, sizes, runs, n = [], [], [], 0
        if n:
            yield flush()

    return docs.mapInArrow(tokens.lean(scan), f"chunk long, ids array<{kind}>, sizes array<int>, held array<boolean>, vocab binary, codes binary")


class _Chunk:
    """A chunk's vocabulary and tokens; the code of a beginning, as first word, is one past the vocabulary."""

    def __init__(self, sizes: np.ndarray, vocab: bytes, codes: bytes):
        self.vocab, self.code = np.frombuffer(vocab, np.uint64), _unpack(codes, np.int32)
        self.firsts = np.append(self.vocab, BEGIN)
        self.start = np.concatenate([[0], np.cumsum(sizes)[:-1]])
        self.before = np.empty_like(self.code)
        self.before[1:] = self.code[:-1]
        self.before[self.start] = len(self.vocab)

    def pairs(self, chosen: np.ndarray | slice = slice(None)) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(first, hash, inverse, count) of the distinct bigrams that end at the chosen tokens, by first word."""
        both = self.before[chosen].astype(np.int64)
        both *= len(self.vocab)
        both += self.code[chosen]
        order = np.argsort(both)
        both = both[order]
        new = np.ones(len(both), bool)
        new[1:] = both[1:] != both[:-1]
        inverse = np.empty(len(both), np.int32)
        inverse[order] = np.cumsum(new, dtype=np.int32) - 1
        del order
        at = np.flatnonzero(new)
        count, both = np.diff(np.append(at, len(both))), both[at]
        first = both // len(self.vocab)
        both -= first * len(self.vocab)
        grams = np.empty(len(both), np.uint64)
        for low in range(0, len(both), PIECE):
            some = slice(low, low + PIECE)
            grams[some] = pair_hash(self.firsts[first[some]], self.vocab[both[some]])
        return first, grams, inverse, count

    def levels(self, shard: Shard, hot: Hot, part_bits: int, probes: tuple[int, int]) -> np.ndarray:
        """Level that the shard holds for the bigram of each token."""
        width, _ = _find(hot, self.firsts)
        here = ((shard.bits > 0)[_lead(self.firsts, part_bits)] | (width > 0))[self.before]
        first, grams, inverse, _ = self.pairs(here)
        part = _parts_of(self.firsts[first], width[first], grams, part_bits)
        del first
        out = np.zeros(len(self.code), np.uint8)
        out[here] = probe_levels(grams, shard, part_bits, part, probes)[inverse]
        return out

    def asked(self, hot: Hot, part_bits: int) -> np.ndarray:
        """Codes of the first words that are not hot, part by part: the order of the answers."""
        codes = np.flatnonzero(_find(hot, self.firsts)[1] < 0)
        return codes[np.argsort(_lead(self.firsts[codes], part_bits), kind="stable")]

    def sums(self, answers: np.ndarray, hot: Hot, part_bits: int) -> np.ndarray:
        """Sum of readings of each first word, from the answers of all parts in order."""
        out = np.zeros(len(self.firsts))
        out[self.asked(hot, part_bits)] = answers
        at = _find(hot, self.firsts)[1]
        out[at >= 0] = hot.sums[at[at >= 0]]
        return out


def _cells(counted: list[tuple[np.ndarray, np.ndarray, type]], chunk: int, names: list[str]) -> pa.RecordBatch:
    """Rows (part, chunk, packed columns) of arrays that are sorted by part; each comes with the parts of its entries."""
    some = np.unique(np.concatenate([part for part, _, _ in counted]))
    cols = [pa.array(some, pa.int32()), pa.array(np.full(len(some), chunk), pa.int64())]
    for part, x, kind in counted:
        low, high = np.searchsorted(part, some), np.searchsorted(part, some, side="right")
        x = x.astype(kind)
        cols.append(pa.array([x[p:q].tobytes() if kind is np.uint64 else _pack(x[p:q]) for p, q in zip(low, high)], pa.binary()))
    return pa.RecordBatch.from_arrays(cols, names=["part", "chunk", *names])


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, _Chunk, np.ndarray]]:
    """(chunk, its tokens, which of them are learned from) of a stream's rows (chunk, sizes, held, vocab, codes)."""
    for batch in batches:
        for row in range(batch.num_rows):
            chunk, sizes, held, words, codes = (batch.column(i)[row] for i in range(5))
            sizes = np.asarray(sizes.values)
            yield chunk.as_py(), _Chunk(sizes, words.as_py(), codes.as_py()), ~np.repeat(held.values.to_numpy(zero_copy_only=False), sizes)


def _word_counts(stream: DataFrame, part_bits: int) -> DataFrame:
    """(part, chunk, words, counts), packed, one row per part and chunk."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk, own, learn in _rows(batches):
            part = _lead(own.vocab, part_bits)
            counts = np.bincount(own.code[learn], minlength=len(own.vocab))
            yield _cells([(part, own.vocab, np.uint64), (part, counts, np.uint32)], chunk, ["words", "counts"])

    return stream.select("chunk", "sizes", "held", "vocab", "codes").mapInArrow(tokens.lean(scan), "part int, chunk long, words binary, counts binary")


def _joined(column: pa.ChunkedArray, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """All entries of a packed column, and how many each row has."""
    runs = [np.frombuffer(x.as_py(), kind) if kind is np.uint64 else _unpack(x.as_py(), kind) for x in column]
    return np.concatenate(runs), np.array([len(r) for r in runs])


_TOTALS = "kind int, part int, chunk long, payload binary, distinct long, total long, ends long"


def _totals(part: int, kinds: list[int], chunks: list[int | None], payload: list[bytes], distinct: int = 0, total: int = 0, ends: int = 0) -> pa.Table:
    """Rows of _TOTALS; the numbers stand in the first one."""
    more = [0] * (len(kinds) - 1)
    cols = [pa.array(kinds, pa.int32()), pa.array([part] * len(kinds), pa.int32()), pa.array(chunks, pa.int64()), pa.array(payload, pa.binary()), *[pa.array([x] + more, pa.int64()) for x in (distinct, total, ends)]]
    return pa.Table.from_arrays(cols, names=["kind", "part", "chunk", "payload", "distinct", "total", "ends"])


def _word_totals(counted: DataFrame, share: int) -> DataFrame:
    """Of each part: its hot words with their counts (kind 0), and the counts that each chunk asked for (kind 1)."""

    def one(group: pa.Table) -> pa.Table:
        words, sizes = _joined(group.column("words"), np.uint64)
        counts, _ = _joined(group.column("counts"), np.uint32)
        keys, code = np.unique(words, return_inverse=True)
        total = np.bincount(code, weights=counts, minlength=len(keys)).astype(np.int64)
        chunks = group.column("chunk").to_pylist()
        answers = [_pack(x) for x in np.split(total[code], np.cumsum(sizes)[:-1])]
        often = keys[total > share].tobytes() + total[total > share].tobytes()
        ends = int(total[keys == END].sum())
        tokens.trim()
        return _totals(group.column("part")[0].as_py(), [0] + [1] * len(chunks), [None] + chunks, [often] + answers, int((total > 0).sum()), int(total.sum()), ends)

    return counted.groupBy("part").applyInArrow(one, _TOTALS)


def _pair_counts(stream: DataFrame, part_bits: int, hot: Hot) -> DataFrame:
    """(part, chunk, words, runs, pairs, counts), packed: first words, how many bigrams each has here, and these with their counts."""
    sent = stream.sparkSession.sparkContext.broadcast(tuple(hot))

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hot = Hot(*sent.value)
        for chunk, own, learn in _rows(batches):
            width, at = _find(hot, own.firsts)
            first, grams, _, count = own.pairs(learn)
            part = _parts_of(own.firsts[first], width[first], grams, part_bits)
            order = np.argsort(part, kind="stable")
            first, grams, count, part = (x[order] for x in (first, grams, count, part))
            n = len(own.firsts)
            cell, runs = np.unique(part * n + first, return_counts=True)
            lone = np.flatnonzero(at < 0)
            every = np.union1d(cell, _lead(own.firsts[lone], part_bits) * n + lone)
            of = np.zeros(len(every), np.int64)
            of[np.searchsorted(every, cell)] = runs
            yield _cells([(every // n, own.firsts[every % n], np.uint64), (every // n, of, np.uint32), (part, grams, np.uint64), (part, count, np.uint32)], chunk, ["words", "runs", "pairs", "counts"])

    return stream.select("chunk", "sizes", "held", "vocab", "codes").mapInArrow(tokens.lean(scan), "part int, chunk long, words binary, runs binary, pairs binary, counts binary")


def _pair_totals(counted: DataFrame, hot: Hot, probes: tuple[int, int]) -> DataFrame:
    """Of each part: its block (kind 0), sums of readings that each chunk asked for (kind 1), and its shares of hot words' sums (kind 2)."""
    sent = counted.sparkSession.sparkContext.broadcast(tuple(hot))

    def one(group: pa.Table) -> pa.Table:
        words, sizes = _joined(group.column("words"), np.uint64)
        runs, _ = _joined(group.column("runs"), np.uint32)
        grams, _ = _joined(group.column("pairs"), np.uint64)
        counts, _ = _joined(group.column("counts"), np.uint32)
        names, word = np.unique(words, return_inverse=True)
        keys, code = np.unique(grams, return_inverse=True)
        del grams, words
        seen = np.bincount(code, weights=counts, minlength=len(keys)).astype(np.int64)
        first = np.zeros(len(keys), np.int64)
        first[code] = np.repeat(word, runs)
        del code, counts, runs
        block = build_block(keys, seen, probes)
        whole = Shard(block, np.zeros(1, np.int64), np.array([8 * len(block)]))
        read = level_counts()[probe_levels(keys, whole, 0, probes=probes, held=levels_of(seen))]
        sums = np.bincount(first, weights=read, minlength=len(names)).astype(np.int64)
        is_hot = _find(Hot(*sent.value), names)[1] >= 0
        answers = [_pack(sums[own][~is_hot[own]]) for own in np.split(word, np.cumsum(sizes)[:-1])]
        shares = names[is_hot].tobytes() + sums[is_hot].tobytes()
        chunks = group.column("chunk").to_pylist()
        tokens.trim()
        return _totals(group.column("part")[0].as_py(), [0, 2] + [1] * len(chunks), [None, None] + chunks, [block.tobytes(), shares] + answers)

    return counted.groupBy("part").applyInArrow(one, _TOTALS)


def _numbers(rows: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, numbers) of small payloads, each hashes and then as many numbers; hashes may repeat."""
    runs = [bytes(r["payload"]) for r in rows.where(F.length("payload") > 0).select("payload").collect()]
    words = [np.frombuffer(r, np.uint64, len(r) // 16) for r in runs]
    return np.concatenate([np.zeros(0, np.uint64), *words]), np.concatenate([np.zeros(0, np.int64), *[np.frombuffer(r, np.int64, len(r) // 16, len(r) // 2) for r in runs]])


def _shards(blocks: DataFrame, parts: int) -> Iterator[Shard]:
    """Shards of at most SHARD_BYTES, one at a time (a larger single block is one shard)."""
    sizes = sorted((r["part"], r["size"]) for r in blocks.select("part", F.length("payload").alias("size")).collect())
    group: list[int] = []
    held = 0
    groups = [group]
    for part, size in sizes:
        if group and held + size > SHARD_BYTES:
            group, held = [], 0
            groups.append(group)
        group.append(part)
        held += size
    for group in groups:
        offset, bits = np.zeros(parts, np.int64), np.zeros(parts, np.int64)
        data, at = [], 0
        if group:
            for r in blocks.where(F.col("part").between(group[0], group[-1])).select("part", "payload").toLocalIterator():
                offset[r["part"]], bits[r["part"]] = at, 8 * len(r["payload"])
                data.append(bytes(r["payload"]))
                at += len(r["payload"])
        yield Shard(np.frombuffer(b"".join(data), np.uint8), offset, bits)


def _levels(stream: DataFrame, sent, part_bits: int, probes: tuple[int, int]) -> DataFrame:
    """(chunk, part, kind, payload): for each chunk, the levels that one shard holds for its tokens' bigrams."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, hot = Shard(*sent.value[0]), Hot(*sent.value[1])
        for batch in batches:
            for row in range(batch.num_rows):
                chunk, sizes, vocab, codes = (batch.column(i)[row] for i in range(4))
                found = _Chunk(np.asarray(sizes.values), vocab.as_py(), codes.as_py()).levels(shard, hot, part_bits, probes)
                yield pa.RecordBatch.from_arrays([pa.array([chunk.as_py()], pa.int64()), pa.array([0], pa.int32()), pa.array([LEVELS], pa.int32()), pa.array([_pack(found)], pa.binary())], names=["chunk", "part", "kind", "payload"])

    return stream.select("chunk", "sizes", "vocab", "codes").mapInArrow(tokens.lean(scan), "chunk long, part int, kind int, payload binary")


class Fit(NamedTuple):
    """What was learned: answers to the chunks (chunk, part, kind, payload), blocks of the filter, and small facts."""

    stream: DataFrame
    answers: DataFrame
    blocks: DataFrame
    block_bytes: int
    hot: Hot
    part_bits: int
    probes: tuple[int, int]
    total: int
    distinct: int
    ends: int


def fit(stream: DataFrame, stage: Stage) -> Fit:
    """Count words and bigrams of a staged token stream and build the filter."""
    tokens_all = stream.select(F.sum(F.aggregate("sizes", F.lit(0).cast("long"), lambda a, x: a + x)).alias("n")).first()["n"] or 0
    part_bits = max(3, int(np.ceil(np.log2(max(1, tokens_all / PART_TOKENS)))))
    share = max(PART_TOKENS, tokens_all >> HOT_BITS)
    words = stage.put(_word_totals(_word_counts(stream, part_bits), share), "words", "kind")
    facts = words.where("kind = 0").agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("distinct", "total", "ends")]).first()
    names, counts = _numbers(words.where("kind = 0"))
    if facts["ends"] > share:
        names, counts = np.append(names, BEGIN), np.append(counts, facts["ends"])
    order = np.argsort(names)
    width = np.minimum(np.ceil(np.log2(np.maximum(counts, 1) / share)).astype(np.int64), part_bits)
    hot = Hot(names[order], width[order], np.zeros(len(names)))
    # Four probes of one word are worth 3.8 independent ones.
    probes = (max(PROBES[0], 4 * int(np.ceil(np.log2(4000 * max(1, facts["distinct"])) / 3.8))), PROBES[1])
    pairs = stage.put(_pair_totals(_pair_counts(stream, part_bits, hot), hot, probes), "pairs", "kind")
    names, sums = _numbers(pairs.where("kind = 2"))
    np.add.at(hot.sums, np.searchsorted(hot.words, names), sums)
    blocks = pairs.where("kind = 0").select("part", "payload")
    size = blocks.agg(F.sum(F.length("payload")).alias("n")).first()["n"] or 0
    answers = [x.where("kind = 1").select("chunk", "part", F.lit(k).alias("kind"), "payload") for x, k in ((words, COUNTS), (pairs, SUMS))]
    return Fit(stream, answers[0].unionAll(answers[1]), blocks, size, hot, part_bits, probes, facts["total"], facts["distinct"], facts["ends"])


def read_answers(own: _Chunk, answers: pa.Table, hot: Hot, part_bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Count of each word of a chunk, and sum of readings of each first word."""
    answers = answers.sort_by("part")
    count, sums = (np.concatenate([_unpack(p.as_py(), np.int64) for p, k in zip(answers.column("payload"), answers.column("kind")) if k.as_py() == of]) for of in (COUNTS, SUMS))
    return count, own.sums(sums, hot, part_bits)


def _scored(model: Fit, sent) -> DataFrame:
    """Per document: sums of log probabilities for each class of first word and value of the grid.

    ``sent`` broadcasts the only shard, or none and the hot words; the answers hold levels then.
    """
    id_type = model.stream.schema["ids"].dataType.elementType.simpleString()
    counts_of = level_counts()
    k = len(GRID)
    total, rest, ends, part_bits, probes = model.total, 0.5 * (model.distinct + 1), model.ends, model.part_bits, model.probes

    def one(left: pa.Table, right: pa.Table) -> pa.Table:
        ids = left.column("ids").combine_chunks().flatten()
        sizes = np.asarray(left.column("sizes")[0].values)
        held = left.column("held")[0].values.to_numpy(zero_copy_only=False)
        own = _Chunk(sizes, left.column("vocab")[0].as_py(), left.column("codes")[0].as_py())
        shard, hot = sent.value[0], Hot(*sent.value[1])
        count, sums = read_answers(own, right, hot, part_bits)
        if shard is None:
            level = np.zeros(len(own.code), np.uint8)
            for payload, kind in zip(right.column("payload"), right.column("kind")):
                if kind.as_py() == LEVELS:
                    np.maximum(level, _unpack(payload.as_py(), np.uint8), out=level)
        else:
            level = own.levels(Shard(*shard), hot, part_bits, probes)
        groups, n = len(CLASSES) + 1, len(sizes)
        owners = np.repeat(np.arange(n, dtype=np.int32), sizes)
        per, out, known, base = np.zeros((n * groups, k)), np.zeros((groups, k)), np.zeros(n), np.zeros(n)
        starts = np.append(count, ends)
        for low in range(0, len(own.code), SLICE):  # slices bound the memory of what follows
            some = slice(low, low + SLICE)
            c, before, owner = count[own.code[some]], own.before[some], owners[some]
            first, reads, read = starts[before], sums[before], counts_of[level[some]]
            learn = ~held[owner]
            group = np.where(reads > 0, np.searchsorted(CLASSES, first, side="right"), 0)
            slot = owner.astype(np.int64) * groups + group
            plain = (c + 0.5) / (total + rest)
            # Leave one out: the token itself is taken from all its counts.
            plain_out = (np.maximum(c - 1, 0) + 0.5) / (total - 1 + rest)
            ratio = read / np.maximum(reads, 1)
            ratio_out = np.minimum(np.maximum(read - 100, 0) / np.maximum(reads - 100, 100), 1.0)
            known += np.bincount(owner, weights=c > 0, minlength=n)
            base += np.bincount(owner, weights=np.log10(plain), minlength=n)
            for j, a in enumerate(GRID):
                a_here = np.where(group == 0, 0.0, a)
                per[:, j] += np.bincount(slot, weights=np.log10(a_here * ratio + (1 - a_here) * plain), minlength=n * groups)
                lone = np.log10(a_here * ratio_out + (1 - a_here) * plain_out)
                out[:, j] += np.bincount(group[learn], weights=lone[learn], minlength=groups)
        tokens.trim()
        loo = [out.ravel().tolist()] + [None] * (n - 1)
        return pa.table({
            "id": ids, "held_out": pa.array(held), "n_tokens": pa.array(sizes.astype(np.int64)), "n_known": pa.array(known.astype(np.int64)), "base_score": pa.array(base),
            "sums": pa.FixedSizeListArray.from_arrays(pa.array(per.reshape(-1)), groups * k).cast(pa.list_(pa.float64())), "loo": pa.array(loo, pa.list_(pa.float64())),
        })

    shape = f"id {id_type}, held_out boolean, n_tokens long, n_known long, base_score double, sums array<double>, loo array<double>"
    return model.stream.groupBy("chunk").cogroup(model.answers.groupBy("chunk")).applyInArrow(one, shape)


def score_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", modulus: int = 5, test_rest: int = 1) -> DataFrame:
    """Per row: id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    Null and empty texts have one token, the end. Repeated rows count each time. If all
    rows are held out, every count is 0 and all words get the same probability. An empty
    table gives an empty result.
    """
    spark = docs.sparkSession
    ship(spark)
    stage = Stage(spark, "ngram")
    stream = stage.put(token_stream(docs.select(docs[id_col].alias("id"), docs[text_col].cast("string").alias("text")), modulus, test_rest), "stream")
    model = fit(stream, stage)
    if model.block_bytes <= SHARD_BYTES:
        sent = spark.sparkContext.broadcast((tuple(next(_shards(model.blocks, 1 << model.part_bits))), tuple(model.hot)))
    else:
        sent = spark.sparkContext.broadcast((None, tuple(model.hot)))
        answers = model.answers
        for i, shard in enumerate(_shards(model.blocks, 1 << model.part_bits)):
            block = spark.sparkContext.broadcast((tuple(shard), tuple(model.hot)))
            answers = answers.unionAll(stage.put(_levels(stream, block, model.part_bits, model.probes), f"levels{i}"))
            block.destroy()
        model = model._replace(answers=answers)
    per = stage.put(_scored(model, sent), "scored")
    k, groups = len(GRID), len(CLASSES) + 1
    sums = per.where("loo is not null").select(F.posexplode("loo")).groupBy("pos").agg(F.sum("col").alias("s")).collect()
    grid = np.zeros(groups * k)
    for r in sums:
        grid[r["pos"]] = r["s"]
    best = grid.reshape(groups, k).argmax(axis=1)
    score = reduce(lambda a, b: a + b, [F.element_at("sums", int(g * k + best[g]) + 1) for g in range(groups)])
    return per.select(F.col("id").alias(id_col), "held_out", "n_tokens", "n_known", F.lit(model.total).cast("long").alias("train_tokens"), "base_score", score.alias("score"))


def op4_ngram(spark, sf_dir: str) -> DataFrame:
    """Language-model scores of all ``documents``."""
    return score_documents(table(spark, sf_dir, "documents"))
