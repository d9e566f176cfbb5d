"""Each operator against brute force on small tables, and on awkward ones."""

import hashlib
import math
import random
import re
import time
import tracemalloc
import zlib
from collections import Counter
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from linkmesh.llm import decontaminate, embeddings, lines, minhash, mixing, ngram, passages, pii, secrets, tokens, toxicity
from linkmesh.staging import Stage

DOCS = "doc_id long, text string, lang string, source string, n_chars long, id string, key int, size string, regions int"
LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
VOCABULARY = [f"w{i}é" if i % 7 == 0 else f"Word{i}" for i in range(400)]


def words(text):
    return (text or "").encode().translate(LOWER).split()


def docs_of(spark, rows):
    full = [(i, t, "en", f"src{(i or 0) % 3}", len(t or ""), "x", 1, "y", 2) for i, t in rows]
    return spark.createDataFrame(full, DOCS).repartition(3)


def prose(rng, n):
    return " ".join(rng.choice(VOCABULARY) + rng.choice(["", "", ",", ".", ".\n"]) for _ in range(n))


def corpus(seed=3):
    """Texts with copies, near copies and shared passages, and awkward rows."""
    rng = random.Random(seed)
    rows = [(i, prose(rng, rng.randint(1, 160))) for i in range(60)]
    for i in range(60, 80):
        base = rng.choice(rows[:60])[1].split(" ")
        for _ in range(rng.randint(0, 4)):
            base[rng.randrange(len(base))] = rng.choice(VOCABULARY)
        rows.append((i, " ".join(base)))
    passage = prose(rng, 70)
    rows += [(i, f"{prose(rng, 40)} {passage} {prose(rng, 30)}") for i in range(80, 86)]
    return rows


AWKWARD = [(100, None), (101, ""), (102, "   \n\t "), (None, "a null id"), (103, "one"), (104, "Ö" * 3000), (105, "same words here now again"), (105, "same words here now again"), (106, "\n\n\n"), (107, "word " * 5000)]


@pytest.fixture(scope="module")
def mixed(spark):
    return corpus() + AWKWARD


def components(rows, linked):
    """Smallest id reachable, over rows with an id."""
    ids = sorted(rows)
    label = {i: i for i in ids}
    changed = True
    while changed:
        changed = False
        for a in ids:
            for b in ids:
                if label[b] < label[a] and linked(a, b):
                    label[a] = label[b]
                    changed = True
    return label


# --- Tokens.


def test_words_and_hashes_follow_bytes():
    texts = ["A b\tc", None, "", " x ", "é É\x0b\x0cQ", "b c", "a" * 10]
    parts = list(tokens.slices(pa.array(texts), most=8))
    seen = {}
    for part in parts:
        w = tokens.words(part)
        for i in range(len(part.bounds) - 1):
            own = words(texts[part.row + i])
            assert w.first[i + 1] - w.first[i] == len(own)
            for name, h in zip(own, w.hash[w.first[i] : w.first[i + 1]]):
                assert seen.setdefault(name, h) == h
    assert len(set(seen.values())) == len(seen)


# --- 1: near-duplicate documents.


def shingles(text):
    w = words(text)
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_minhash_matches_brute_force(spark, mixed):
    got = {r["doc_id"]: r for r in minhash.near_duplicates(docs_of(spark, mixed)).collect() if r["doc_id"] is not None}
    sets = {i: shingles(t) for i, t in mixed if i is not None}

    def linked(a, b):
        x, y = sets[a], sets[b]
        return bool(x and y) and 100 * len(x & y) >= 75 * len(x | y)

    want = components(sets, linked)
    assert {i: r["component_id"] for i, r in got.items()} == want
    assert {i: r["n_shingles"] for i, r in got.items()} == {i: len(s) for i, s in sets.items()}
    assert all(r["kept"] == (i == want[i]) for i, r in got.items())
    assert len(set(want.values())) < len(want)


def test_minhash_compares_lists_in_blocks(spark, monkeypatch):
    rng = random.Random(1)
    base = prose(rng, 120).split(" ")
    rows = []
    for i in range(60):
        w = list(base)
        for _ in range(rng.randint(0, 9)):
            w[rng.randrange(len(w))] = rng.choice(VOCABULARY)
        rows.append((i, " ".join(w)))
    sets = {i: shingles(t) for i, t in rows}
    want = components(sets, lambda a, b: 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]))
    monkeypatch.setattr(minhash, "BLOCK", 16)
    monkeypatch.setattr(minhash, "TILE", 7)
    monkeypatch.setattr(minhash, "BROADCAST_IDS", 0)
    got = {r["doc_id"]: r["component_id"] for r in minhash.near_duplicates(docs_of(spark, rows)).collect()}
    assert got == want


def test_minhash_compares_sharers_of_a_passage_once(spark, monkeypatch):
    """A passage puts its texts in a list for each of its values; they meet in one crowd, not in every list."""
    rng = random.Random(5)
    passage = " ".join(f"p{i}" for i in range(60))
    rows = [(i, f"{passage} " + " ".join(f"t{i}x{k}" for k in range(16 + i % 3))) for i in range(60)]
    rows += [(60 + i, rows[i][1].rsplit(" ", 1)[0] + " end") for i in range(0, 60, 4)]
    sizes, put = {}, Stage.put

    def counted(self, df, name, by=None):
        back = put(self, df, name, by)
        sizes[name] = back.count() if name == "rest" else None
        return back

    monkeypatch.setattr(Stage, "put", counted)
    got = {r["doc_id"]: r["component_id"] for r in minhash.near_duplicates(docs_of(spark, rows)).collect()}
    sets = {i: shingles(t) for i, t in rows}
    assert got == components(sets, lambda a, b: 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]))
    assert len(set(got.values())) == 60
    assert sizes["rest"] <= 3 * len(rows)


def test_minhash_links_rows_with_null_ids(spark):
    base = prose(random.Random(2), 60).split(" ")
    texts = [" ".join(base[:40] + ["x"] * k + base[40:]) for k in range(0, 9, 2)]
    for ids in ([1, None, None, None, 5], [1, 2, 3, 4, 5], [None, None, None, None, 5], [7, 7, 7, None, 5]):
        got = [r["component_id"] for r in minhash.near_duplicates(docs_of(spark, list(zip(ids, texts)))).collect()]
        assert got == [min(i for i in ids if i is not None)] * 5


def test_minhash_of_a_list_of_20000_near_copies(spark):
    """Copies with one or two changes link with the original, those with four only through copies with two of them."""
    rng = random.Random(13)
    base = [f"b{i}" for i in range(120)]
    other = [f"o{i}" for i in range(60)] + base[60:]

    def changed(places, words=base):
        w = list(words)
        for p in places:
            w[p] = f"c{p}x{places[p]}"
        return " ".join(w)

    rows, want = [], {}
    for i in range(20_000):
        if i % 50 == 49:  # four changes, two of them those of the row before
            new = last | {x: i for x in rng.sample([p for p in range(2, 118) if min(abs(p - q) for q in last) >= 5], 2)}
            rows.append((i, changed(new)))
        elif i % 50 == 20:  # another text that shares the second half
            rows.append((i, changed({rng.randrange(2, 55): i}, other)))
        else:
            spots = rng.sample([10, 30, 50, 70, 90, 110], 2 if i % 50 == 48 else 1)
            last = {p: i for p in spots}
            rows.append((i, changed(last)))
        want[i] = 20 if i % 50 == 20 else 0
    sets = {i: shingles(t) for i, t in rows[:200]}
    assert components(sets, lambda a, b: 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])) == {i: want[i] for i in sets}
    got = {r["doc_id"]: r["component_id"] for r in minhash.near_duplicates(docs_of(spark, rows)).collect()}
    assert got == want


def test_union_estimate_is_exact_for_small_sets():
    rng = np.random.default_rng(0)
    pool = np.unique(rng.integers(0, 2**63, 200).astype(np.uint64))
    a, b = np.sort(pool[:40]), np.sort(pool[10:60])
    assert minhash.union_estimate(a, b, 40, 50) == 30 / 60
    assert minhash.union_estimate(a[:0], b[:0], 0, 0) == 0


# --- 2: mixing.


def test_mixing_meets_targets(spark, mixed):
    rows = mixing.mix_sources(docs_of(spark, mixed)).collect()
    assert len(rows) == len(mixed)
    by = {}
    for r in rows:
        by.setdefault(r["source"], []).append(r)
        assert r["taken"] <= 2 * r["size"]
    total = sum(r["size"] for r in rows)
    assert sum(own[0]["target"] for own in by.values()) == pytest.approx(1.5 * total)
    for own in by.values():
        size = sum(r["size"] for r in own)
        assert own[0]["source_size"] == size and own[0]["target"] <= 2 * size + 1e-9
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= max(r["size"] for r in own)
    again = mixing.mix_sources(docs_of(spark, mixed)).collect()
    assert sorted((str(r["doc_id"]), r["taken"]) for r in again) == sorted((str(r["doc_id"]), r["taken"]) for r in rows)


def test_water_filling_follows_the_clamping_rounds(spark):
    sizes = [("a", 10), ("b", 1000), ("c", 200), ("d", 5), (None, 90), ("e", 0)]
    frame = spark.createDataFrame(sizes, "source string, size long")
    got = {r["source"]: r["target"] for r in mixing.source_targets(frame, "source", "size").collect()}
    names = ["a", "b", "c", "d", "e", None]
    weight = dict(zip(names, [5, 2, 1, 5, 2, 1]))
    size = dict(sizes)
    want, free, left = {}, set(names), 1.5 * sum(size.values())
    while True:
        part = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if part[s] > 2 * size[s]}
        if not over:
            want |= part
            break
        for s in over:
            want[s] = 2.0 * size[s]
            left -= want[s]
        free -= over
    assert got == pytest.approx(want)


# --- 3: decontamination.


def distance_inside(item, text):
    """Smallest edit distance of the item to any stretch of the text."""
    row = [0] * (len(text) + 1)
    for i, c in enumerate(item, 1):
        fresh = [i]
        for j, d in enumerate(text, 1):
            fresh.append(min(row[j - 1] + (c != d), row[j] + 1, fresh[-1] + 1))
        row = fresh
    return min(row)


def test_decontamination_matches_brute_force(spark):
    rng = random.Random(5)
    items = [(k, prose(rng, 18)) for k in range(12)] + [(50, None), (51, "  "), (52, "shortie")]
    rows = []
    for i in range(40):
        text = list(prose(rng, 60))
        if i % 2:
            piece = list(rng.choice(items[:12])[1])
            for _ in range(rng.choice([0, 1, 3, 5, 9, 14])):
                at = rng.randrange(len(piece))
                if rng.random() < 0.4:
                    piece[at] = rng.choice("xyz é")
                elif rng.random() < 0.5:
                    piece[at] = ""
                else:
                    piece[at] += rng.choice("xyz")
            text[50:50] = piece
        rows.append((i, "".join(text)))
    rows += [(90, "here is a SHORTIE."), (91, "shorties here")] + AWKWARD
    frame = spark.createDataFrame(items, "item_id long, text string")
    got = {r["doc_id"]: {x["item_id"] for x in r["found"]} for r in decontaminate.find_regions(docs_of(spark, rows), frame, out_col="found").collect()}
    index = decontaminate.index_items([i for i in items if i[1]])
    for i, text in rows:
        norm = " ".join((text or "").lower().split())
        want = {int(name) for name, codes, e in zip(index.ids, index.codes, index.edits) if distance_inside("".join(map(chr, codes)), norm) <= e}
        want |= {52} if i == 90 else set()
        assert got[i] == want, (i, got[i], want)
    kept = {r["doc_id"] for r in decontaminate.decontaminate(docs_of(spark, rows), frame).collect()}
    assert kept == {i for i, found in got.items() if not found}


def test_regions_point_into_the_text(spark):
    item = "The quick brown fox jumps over the lazy dog and sleeps."
    text = "éé\n\nintro  The  quick brown\nfox jumps over the lazy dog and sleeps. tail"
    items = spark.createDataFrame([(1, item)], "item_id long, text string")
    (r,) = decontaminate.find_regions(spark.createDataFrame([(text,)], "text string"), items).first()["regions"]
    assert text[r["start"] : r["end"]].split() == item.split() and r["distance"] == 0


def test_items_in_several_blocks(spark, monkeypatch):
    rng = random.Random(6)
    items = [(k, prose(rng, 20)) for k in range(9)]
    docs = docs_of(spark, [(i, f"{prose(rng, 30)} {t} end") for i, t in items])
    monkeypatch.setattr(decontaminate, "BLOCK_CHARS", 400)
    got = {r["doc_id"]: [x["item_id"] for x in r["found"]] for r in decontaminate.find_regions(docs, spark.createDataFrame(items, "item_id long, text string"), out_col="found").collect()}
    assert got == {k: [k] for k, _ in items}


# --- 4: language model.


@pytest.mark.parametrize("shard", [1 << 26, 2000])
def test_language_model_counts_and_base(spark, mixed, monkeypatch, shard):
    monkeypatch.setattr(ngram, "SHARD_BYTES", shard)
    monkeypatch.setattr(ngram, "PART_TOKENS", 500)
    got = ngram.score_documents(docs_of(spark, mixed)).collect()
    held = lambda i: zlib.crc32(b"" if i is None else str(i).encode()) % 5 == 1
    counts = Counter()
    for i, t in mixed:
        if not held(i):
            counts.update([*words(t), None])
    n, v = sum(counts.values()), len(counts)
    want = Counter()
    for i, t in mixed:
        own = [*words(t), None]
        base = sum(math.log10((counts[w] + 0.5) / (n + 0.5 * (v + 1))) for w in own)
        want[(i, held(i), len(own), sum(counts[w] > 0 for w in own), n, round(base, 6))] += 1
    assert Counter((r["doc_id"], r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)) for r in got) == want
    assert all(r["score"] < 0 for r in got)
    assert sum(r["score"] for r in got if r["held_out"]) > sum(r["base_score"] for r in got if r["held_out"])


def test_language_model_scores_match_brute_force(spark, mixed, monkeypatch):
    """The whole model by dictionaries; with 40 probes a level no reading is wrong."""
    monkeypatch.setattr(ngram, "PROBES", (40, 40))
    monkeypatch.setattr(ngram, "PART_TOKENS", 500)
    got = {}
    for r in ngram.score_documents(docs_of(spark, mixed)).collect():
        got.setdefault(r["doc_id"], set()).add(round(r["score"], 6))
    held = lambda i: zlib.crc32(b"" if i is None else str(i).encode()) % 5 == 1
    runs = [(i, ["<", *words(t), ">"]) for i, t in mixed]
    count, pair = Counter(), Counter()
    for i, run in runs:
        if not held(i):
            count.update(run)
            pair.update(zip(run, run[1:]))
    n, v = sum(c for w, c in count.items() if w != "<"), len(count) - 1
    worth = [round(x) for x in ngram.level_counts()]
    read = {g: worth[1 + math.floor(math.log(c) / math.log(1.5) + 1e-9)] for g, c in pair.items()}
    sums = Counter()
    for (h, _), q in read.items():
        sums[h] += q
    group = lambda h: sum(count[h] >= c for c in (1, 2, 4, 16, 256)) if sums[h] else 0
    plain = lambda w: (count[w] + 0.5) / (n + 0.5 * (v + 1))
    lone = np.zeros((6, len(ngram.GRID)))
    for i, run in runs:
        for h, w in zip(run, run[1:]):
            if not held(i):
                out = min(max(read[h, w] - 100, 0) / max(sums[h] - 100, 100), 1)
                lone[group(h)] += [math.log10(a * out + (1 - a) * (count[w] - 0.5) / (n - 1 + 0.5 * (v + 1))) for a in ngram.GRID]
    best = [0.0, *ngram.GRID[lone[1:].argmax(axis=1)]]
    for i, run in runs:
        a = [best[group(h)] for h in run]
        want = sum(math.log10(x * read.get((h, w), 0) / max(sums[h], 1) + (1 - x) * plain(w)) for x, h, w in zip(a, run, run[1:]))
        assert any(abs(want - s) < 1e-5 for s in got[i]), (i, want, got[i])


@pytest.mark.parametrize("part_tokens", [1 << 20, 2000])
def test_language_model_probabilities_add_up_to_one(spark, monkeypatch, part_tokens):
    monkeypatch.setattr(ngram, "PART_TOKENS", part_tokens)
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select(F.col("doc_id").alias("id"), "text")
    stage = Stage(spark, "t")
    model = ngram.fit(stage.put(ngram.token_stream(docs, 5, 1), "stream"), stage)
    assert (part_tokens > 10_000) == (len(model.hot.words) == 0)
    shard = next(ngram._shards(model.blocks, 1 << model.part_bits))
    known, firsts = {}, {}
    for r in model.stream.collect():
        own = ngram._Chunk(np.array(r["sizes"]), bytes(r["vocab"]), bytes(r["codes"]))
        count, sums = ngram.read_answers(own, model.answers.where(F.col("chunk") == r["chunk"]).toArrow(), model.hot, model.part_bits)
        known |= {w: c for w, c in zip(own.vocab.tolist(), count.tolist()) if c}
        firsts |= {w: s for w, s in zip(own.firsts.tolist(), sums.tolist()) if s}
    assert len(known) == model.distinct and sum(known.values()) == model.total
    vocab = np.array(sorted(known), np.uint64)
    plain = (np.array([known[w] for w in vocab.tolist()]) + 0.5) / (model.total + 0.5 * (model.distinct + 1))
    unknown = 0.5 / (model.total + 0.5 * (model.distinct + 1))
    rng = random.Random(4)
    sample = rng.sample(sorted(firsts), 50) + sorted(firsts, key=firsts.get)[-5:]
    for h in sample:
        first = np.full(len(vocab), h, np.uint64)
        grams = ngram.pair_hash(first, vocab)
        part = ngram._parts_of(first, ngram._find(model.hot, first)[0], grams, model.part_bits)
        read = ngram.level_counts()[ngram.probe_levels(grams, shard, model.part_bits, part, model.probes)]
        for a in ngram.GRID:
            assert abs((a * read / firsts[h] + (1 - a) * plain).sum() + (1 - a) * unknown - 1) < 0.01


def test_bloom_counts_are_never_too_low():
    rng = np.random.default_rng(2)
    grams = np.unique(rng.integers(0, 2**63, 5000).astype(np.uint64))
    counts = rng.integers(1, 2000, len(grams))
    block = ngram.build_block(grams, counts)
    shard = ngram.Shard(block, np.zeros(1, np.int64), np.array([8 * len(block)]))
    level = ngram.probe_levels(grams, shard, 0)
    want = ngram.levels_of(counts)
    assert (level >= want).all() and (level > want).mean() < 0.2
    absent = ngram.probe_levels(rng.integers(2**62, 2**63, 20_000).astype(np.uint64), shard, 0)
    assert (absent > 0).mean() < 0.03


def test_ngram_memory_of_a_chunk_is_bounded():
    """Workers share 3,000 MB with their heap: distinct bigrams and probes of a chunk take little beside its tokens."""
    rng = np.random.default_rng(5)
    vocab = np.unique(rng.integers(0, 2**63, 200_000).astype(np.uint64))
    codes = (len(vocab) * rng.random(ngram.CHUNK_TOKENS) ** 3).astype(np.int32)
    own = ngram._Chunk(np.full(ngram.CHUNK_TOKENS // 1024, 1024), vocab.tobytes(), ngram._pack(codes))
    first, grams, inverse, count = own.pairs()
    both = own.before.astype(np.int64) * len(vocab) + own.code
    want, there, times = np.unique(both, return_inverse=True, return_counts=True)
    assert (first == want // len(vocab)).all() and (inverse == there).all() and (count == times).all()
    assert (grams == ngram.pair_hash(own.firsts[first], vocab[want % len(vocab)])).all()
    hot = ngram.Hot(np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0))
    del both, want, there, times, inverse, first
    peaks = []
    tracemalloc.start()
    try:
        block = ngram.build_block(grams, count, (28, 8))
        peaks.append(tracemalloc.get_traced_memory()[1])
        tracemalloc.reset_peak()
        shard = ngram.Shard(block, np.zeros(1, np.int64), np.array([8 * len(block)]))
        levels = own.levels(shard, hot, 0, (28, 8))
        peaks.append(tracemalloc.get_traced_memory()[1])
    finally:
        tracemalloc.stop()
    assert (levels >= 1).all()
    assert max(peaks) < 72 << 20, peaks


# --- 5: vectors.


def test_vectors_match_brute_force(spark):
    rng = np.random.default_rng(4)
    base = rng.normal(size=(60, 16))
    rows = [(i, v.tolist()) for i, v in enumerate(base)]
    rows += [(100 + i, (base[i % 20] + rng.normal(size=16) * 0.15).tolist()) for i in range(80)]
    rows += [(200, base[3].tolist()), (201, base[3].tolist()), (202, (base[3] * 7).tolist())]
    rows += [(300, None), (301, [0.0] * 16), (302, [float("nan")] + [1.0] * 15), (303, [1.0, None] + [0.0] * 14), (304, []), (305, [1.0, 2.0]), (306, [1.0, 2.0]), (307, [1e300, 2e300])]
    got = {r["vec_id"]: r for r in embeddings.near_duplicate_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)).collect()}
    unit = {i: np.array(v) / np.abs(v).max() for i, v in rows if i < 300 or i >= 305}

    def linked(a, b):
        x, y = unit.get(a), unit.get(b)
        return x is not None and y is not None and len(x) == len(y) and x @ y / np.sqrt((x @ x) * (y @ y)) >= 0.9

    want = components({i: 0 for i, _ in rows}, linked)
    assert {i: r["component_id"] for i, r in got.items()} == want
    assert {i: r["n_links"] for i, r in got.items()} == {a: sum(a != b and linked(a, b) for b, _ in rows) for a, _ in rows}


@pytest.mark.parametrize("split", [16_384, 20])
def test_vector_recall_in_64_dimensions(spark, monkeypatch, split):
    monkeypatch.setattr(embeddings, "SPLIT", split)
    monkeypatch.setattr(embeddings, "PART_SAMPLE", 30)
    rng = np.random.default_rng(9)
    base = rng.normal(size=(700, 64))
    base /= np.linalg.norm(base, axis=1)[:, None]
    noise = rng.normal(size=(700, 64))
    noise -= (noise * base).sum(axis=1)[:, None] * base
    noise /= np.linalg.norm(noise, axis=1)[:, None]
    cosine = rng.uniform(0.9, 0.95, 700)[:, None]
    near = cosine * base + np.sqrt(1 - cosine**2) * noise
    rows = [(i, v.tolist()) for i, v in enumerate(np.concatenate([base, near]))]
    monkeypatch.setattr(embeddings, "BLOCK", 64)
    got = embeddings.near_duplicate_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    x = np.array([v for _, v in rows])
    x /= np.linalg.norm(x, axis=1)[:, None]
    brute = (x @ x.T >= 0.9).sum() - len(x)
    found = got.agg(F.sum("n_links")).first()[0]
    assert 0.99 * brute <= found <= brute


@pytest.mark.parametrize("block", [16, 1 << 18])
def test_vectors_without_structure_are_not_sent_to_every_cell(spark, monkeypatch, block):
    """Near borders are everywhere in 64 dimensions: what is written stays a few times the vectors. Small bins split cells."""
    monkeypatch.setattr(embeddings, "BLOCK", block)
    rng = np.random.default_rng(11)
    n = 120 if block == 16 else 3000
    x = rng.normal(size=(n, 64))
    x[n // 2 :: 3] = x[: len(x[n // 2 :: 3])] + rng.normal(size=(len(x[n // 2 :: 3]), 64)) * 0.45
    x = x.astype(np.float32)
    written, put = [], Stage.put

    def weighed(self, df, name, by=None):
        back = put(self, df, name, by)
        written.append(sum(f.stat().st_size for f in Path(back._staged_at.removeprefix("file://")).glob("*.parquet")))
        return back

    monkeypatch.setattr(Stage, "put", weighed)
    got = embeddings.near_duplicate_vectors(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>").repartition(3))
    got = {r["vec_id"]: r for r in got.collect()}
    x = x.astype(np.float64)
    x /= np.linalg.norm(x, axis=1)[:, None]
    near = x @ x.T >= 0.9
    assert [got[i]["n_links"] for i in range(n)] == (near.sum(axis=1) - 1).tolist() and near.sum() > n + n // 10
    if n == 3000:
        assert sum(written) < 3 * n * 64 * 4
    else:
        assert {i: r["component_id"] for i, r in got.items()} == components({i: 0 for i in range(n)}, lambda a, b: near[a, b])


@pytest.mark.parametrize("split", [16_384, 100])
def test_vectors_of_a_hot_group_in_few_directions(spark, monkeypatch, split):
    monkeypatch.setattr(embeddings, "SPLIT", split)
    monkeypatch.setattr(embeddings, "PART_SAMPLE", 60)
    rng = np.random.default_rng(12)
    hot = np.zeros((400, 64))
    hot[:, 0] = 1
    noise = rng.normal(size=(400, 4))
    hot[:, 1:5] = 0.33 * noise / np.linalg.norm(noise, axis=1)[:, None]
    x = np.concatenate([hot, rng.normal(size=(800, 64))])
    x /= np.linalg.norm(x, axis=1)[:, None]
    got = embeddings.near_duplicate_vectors(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>"))
    assert {r["vec_id"]: r["n_links"] for r in got.collect()} == dict(enumerate(((x @ x.T >= 0.9).sum(axis=1) - 1).tolist()))


# --- 6: passages.


def test_passages_drop_staged_tables_that_nothing_reads(spark, mixed, monkeypatch):
    held, live, put = {}, {}, Stage.put

    def noted(self, df, name, by=None):
        back = put(self, df, name, by)
        held[name] = Path(back._staged_at.removeprefix("file://"))
        live[name] = {n for n, path in held.items() if path.exists()}
        return back

    monkeypatch.setattr(Stage, "put", noted)
    assert passages.repeated_passages(docs_of(spark, mixed)).count() > 5
    assert not live["twice"] & {"windows", "inside", "texts", "sided", "met", "runs", "run-firsts"}
    assert not live["pairs"] & {"collisions", "twice", "lists"}
    left = {n for n, path in held.items() if path.exists()}
    assert not left & {"both", "texts-again", "sided-again", "members", "pairs", "regions"} and {"passages", "rest", "more"} <= left


def test_passages_move_stretches_in_packs(spark, monkeypatch):
    rng = random.Random(63)
    pool = [" ".join(f"s{k}x{j}" for j in range(80)) for k in range(6)]
    rows = [(i, " ".join([f"a{i}b{j}" for j in range(60)] + rng.sample(pool, 2)).replace(f"x{i % 80} ", f"y{i} ")) for i in range(120)]
    staged, put = {}, Stage.put

    def noted(self, df, name, by=None):
        back = put(self, df, name, by)
        staged[name] = back.count()
        return back

    monkeypatch.setattr(Stage, "put", noted)
    assert passages.repeated_passages(docs_of(spark, rows)).count() > 100
    # One row a part and chunk; before, one for each stretch.
    assert staged["twice"] < 100


def test_visits_do_not_depend_on_the_order_of_their_rows():
    rng = np.random.default_rng(64)
    base = rng.integers(0, 1 << 32, 60).astype(np.uint32)
    runs = [base.copy() for _ in range(12)]
    for k, run in enumerate(runs):
        run[10 + 3 * (k % 4)] = k
    rows = [{"side": side, "id": k, "at": 5, "to": 50, "lo": 0, "near": run.tobytes(), "spots": [5, 50]} for k, run in enumerate(runs) for side in (0, 1)]
    kinds = pa.schema([("side", pa.int32()), ("id", pa.int64()), ("at", pa.int32()), ("to", pa.int32()), ("lo", pa.int32()), ("near", pa.binary()), ("spots", pa.list_(pa.int32()))])
    got = [sorted(passages._visit(pa.Table.from_pylist([rows[i] for i in order], kinds), 5, 46, 75)) for order in (range(24), range(23, -1, -1), rng.permutation(24))]
    assert got[0] and got[0] == got[1] == got[2]


def test_visits_give_rows_that_cover_new_words_only():
    """Thirty runs share a head, and one place far behind it that no passage reaches: a row each, not one for each pair."""
    rng = np.random.default_rng(65)
    base = rng.integers(0, 1 << 32, 200).astype(np.uint32)
    rows = []
    for k in range(30):
        run = np.concatenate([base[:60], rng.integers(0, 1 << 32, 130).astype(np.uint32), base[190:]])
        rows += [{"side": side, "id": k, "at": 5, "to": 195, "lo": 0, "near": run.tobytes(), "spots": [5, 195], "bare": np.packbits(np.arange(204) >= 64 * (k > 20)).tobytes()} for side in (0, 1)]
    kinds = [("side", pa.int32()), ("id", pa.int64()), ("at", pa.int32()), ("to", pa.int32()), ("lo", pa.int32()), ("near", pa.binary()), ("spots", pa.list_(pa.int32()))]
    got = passages._visit(pa.Table.from_pylist(rows, pa.schema(kinds)), 5, 46, 75)
    assert [r[:3] for r in sorted(got)] == [(k, 0, 64) for k in range(1, 30)]
    # Rows of earlier rounds cover the head in the last nine.
    got = passages._visit(pa.Table.from_pylist(rows, pa.schema([*kinds, ("bare", pa.binary())])), 5, 46, 75)
    assert [r[:3] for r in sorted(got)] == [(k, 0, 64) for k in range(1, 21)]


def test_many_pairs_are_verified_as_single_ones_are():
    rng, found = np.random.default_rng(66), 0
    for _ in range(60):
        base = rng.integers(0, rng.choice([40, 100_000]), rng.integers(20, 160)).astype(np.uint32)
        runs = []
        for _ in range(10):
            run = base.copy()
            hit = rng.integers(0, len(run), rng.integers(0, len(run) // 3))
            run[hit] = rng.integers(0, 200, len(hit))
            runs.append(np.insert(run, rng.integers(0, len(run) + 1, 5), 7) if rng.random() < 0.3 else run[rng.integers(0, 20) :])
        codes, least = passages.Codes(runs), int(rng.choice([8, 20, 46]))
        want = [passages.verify(codes.runs[0], x, least, 75, codes) for x in codes.runs[1:]]
        assert passages.verify_many(codes, 0, list(range(1, 10)), least, 75) == want
        found += sum(map(bool, want))
    assert found > 100


def test_pairs_of_many_lengths_are_verified_as_single_ones_are(monkeypatch):
    rng, xs, ys = np.random.default_rng(68), [], []
    for _ in range(400):
        base = rng.integers(0, rng.choice([40, 1 << 32]), rng.integers(10, 400)).astype(np.uint32)
        other = base.copy()
        hit = rng.integers(0, len(base), rng.integers(0, len(base) // 4))
        other[hit] = rng.integers(0, 1 << 32, len(hit))
        xs.append(base[rng.integers(0, 10) :])
        ys.append(np.concatenate([rng.integers(0, 1 << 32, rng.integers(0, 60)).astype(np.uint32), other, base[: rng.integers(0, len(base))]]))
    want = [passages.verify(x, y, 20, 75) if min(len(x), len(y)) >= 20 else [] for x, y in zip(xs, ys)]
    for places, cells in ((1 << 11, 1 << 17), (1 << 8, 1 << 12)):
        monkeypatch.setattr(passages, "PLACES", places)
        monkeypatch.setattr(passages, "CELLS", cells)
        assert passages.verify_pairs(xs, ys, 20, 75) == want
    assert sum(map(bool, want)) > 200 and sum(len(x) > 1 for x in want) > 10
    calls = []
    monkeypatch.setattr(passages, "PLACES", 1 << 11)
    monkeypatch.setattr(passages, "verify", lambda *args: calls.append(args))
    assert passages.verify_pairs(xs, ys, 20, 75) == want and not calls
    assert passages.verify_pairs([], [], 20, 75) == []


def test_collisions_move_in_packs(spark, mixed, monkeypatch):
    staged, put = {}, Stage.put

    def noted(self, df, name, by=None):
        back = put(self, df, name, by)
        staged[name] = back.columns
        return back

    monkeypatch.setattr(Stage, "put", noted)
    assert passages.repeated_passages(docs_of(spark, mixed)).count() > 5
    # Before, one row for each collision.
    assert sorted(staged["windows"]) == sorted(staged["collisions"]) == ["kind", "packed", "part"]


def test_visits_do_not_verify_pair_by_pair(monkeypatch):
    """Sixty near copies whose ends no passage reaches look at all earlier ones: 1,770 pairs, none by itself."""
    rng = np.random.default_rng(67)
    base = rng.integers(0, 1 << 32, 200).astype(np.uint32)
    rows = []
    for k in range(60):
        run = base.copy()
        run[rng.integers(60, 190, 60)] = rng.integers(0, 1 << 32, 60).astype(np.uint32)
        rows += [{"side": side, "id": k, "at": 5, "to": 195, "lo": 0, "near": run.tobytes(), "spots": [5, 195]} for side in (0, 1)]
    kinds = [("side", pa.int32()), ("id", pa.int64()), ("at", pa.int32()), ("to", pa.int32()), ("lo", pa.int32()), ("near", pa.binary()), ("spots", pa.list_(pa.int32()))]
    calls = []
    single = passages.verify
    monkeypatch.setattr(passages, "verify", lambda *args: calls.append(args) or single(*args))
    got = passages._visit(pa.Table.from_pylist(rows, pa.schema(kinds)), 5, 46, 75)
    assert {r[0] for r in got} == set(range(1, 60))
    assert not calls


def test_windows_cover_each_long_stretch_once():
    rng = np.random.default_rng(1)
    h = rng.integers(0, 2**63, 60).astype(np.uint64)
    h[20:30] = h[5]
    l, c, r = passages.compact_windows(h, np.array([0, 40]), np.array([40, 60]), 8)
    for lo, hi in ((0, 40), (40, 60)):
        for i in range(lo, hi):
            for j in range(i + 7, hi):
                own = [(a, m, b) for a, m, b in zip(l, c, r) if a <= i <= m <= j <= b]
                assert len(own) == 1 and h[own[0][1]] >> np.uint64(24) == (h[i : j + 1] >> np.uint64(24)).min()


def test_passages_find_every_exact_repeat(spark, mixed):
    got = passages.repeated_passages(docs_of(spark, mixed)).collect()
    texts = {i: words(t) for i, t in mixed if i is not None}
    seen, want = {}, {}
    for i in sorted(texts):
        for p in range(len(texts[i]) - 49):
            run = tuple(texts[i][p : p + 50])
            if seen.setdefault(run, i) != i:
                want.setdefault(i, set()).update(range(p, p + 50))
    covered = {}
    for r in got:
        covered.setdefault(r["doc_id"], set()).update(range(r["start"], r["end"]))
        assert (r["source_doc_id"], r["source_start"]) < (r["doc_id"], r["start"])
        a, b = texts[r["doc_id"]][r["start"] : r["end"]], texts[r["source_doc_id"]][r["source_start"] : r["source_end"]]
        x, y = shingles(b" ".join(a).decode()), shingles(b" ".join(b).decode())
        assert len(a) >= 50 and 100 * len(x & y) >= 75 * len(x | y)
    assert want and all(span <= covered.get(i, set()) for i, span in want.items())


def uncovered_repeats(rows, got, least=50):
    """(words that repeat an earlier run of ``least`` words exactly, those of them in no row)."""
    covered, firsts, want = {}, {}, set()
    for r in got:
        covered.setdefault(r["doc_id"], set()).update(range(r["start"], r["end"]))
    for i, t in rows:
        w = words(t)
        for p in range(len(w) - least + 1):
            j, q = firsts.setdefault(tuple(w[p : p + least]), (i, p))
            if j != i or p - q >= least:
                want.update((i, x) for x in range(p, p + least))
    return len(want), sum(x not in covered.get(i, ()) for i, x in want)


def test_passages_from_a_small_pool_of_stock_lines(spark):
    rng = random.Random(61)
    pool = [" ".join(f"s{k}x{j}" for j in range(12)) for k in range(14)]
    chosen = [rng.sample(pool, 5) for _ in range(40)]
    rows = [(i, " ".join([f"a{i}b{j}" for j in range(30)] + rng.choice(chosen) + [f"c{i}d{j}" for j in range(30)])) for i in range(120)]
    want, missed = uncovered_repeats(rows, passages.repeated_passages(docs_of(spark, rows)).collect())
    assert want and not missed


@pytest.mark.parametrize("paired", [64, 2])
def test_near_passages_from_a_small_pool_of_stock_lines(spark, monkeypatch, paired):
    monkeypatch.setattr(passages, "PAIRED", paired)
    rng = random.Random(62)
    pool = [" ".join(f"s{k}x{j}" for j in range(12)) for k in range(14)]
    chosen, rows, held = [rng.sample(pool, 5) for _ in range(40)], [], {}
    for i in range(120):
        own = " ".join(rng.choice(chosen)).split()
        own[rng.randrange(60)] = f"z{i}"
        held[i] = own
        rows.append((i, " ".join([f"a{i}b{j}" for j in range(30)] + own + [f"c{i}d{j}" for j in range(30)])))
    got = passages.repeated_passages(docs_of(spark, rows)).collect()
    sets = {i: shingles(" ".join(w)) for i, w in held.items()}
    want = [i for i in held if any(100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]) for j in range(i))]
    covered = {i: set().union(*[range(r["start"], r["end"]) for r in got if r["doc_id"] == i]) for i in want}
    assert want and all(len(covered[i] & set(range(30, 90))) >= 50 for i in want)
    for r in got:
        a, b = (shingles(" ".join(dict(rows)[r[k]].split()[r[s] : r[e]])) for k, s, e in (("doc_id", "start", "end"), ("source_doc_id", "source_start", "source_end")))
        assert r["source_doc_id"] < r["doc_id"] and 100 * len(a & b) >= 75 * len(a | b)


def test_passages_inside_one_document_stay_apart(spark):
    def near(w):
        return [f"{x}z" if k in (33, 66) else x for k, x in enumerate(w)]

    rows = []
    for i, gap in enumerate([30, 50, 200, 1000] * 5):
        p, q = ([f"{k}{i}x{j}" for j in range(100)] for k in "pq")
        fill = [[f"{k}{i}g{j}" for j in range(gap)] for k in range(3)]
        rows.append((i, " ".join(p + fill[0] + near(p) + fill[1] + q + fill[2] + near(q))))
    got = passages.repeated_passages(docs_of(spark, rows)).collect()
    for i, t in rows:
        gap = [30, 50, 200, 1000][i % 4]
        held = set().union(*[range(r["start"], r["end"]) for r in got if r["doc_id"] == i])
        for start in (100 + gap, 300 + 3 * gap):
            assert len(held & set(range(start, start + 100))) >= 90, (i, gap, start)


# --- 7: personal data.

PII_TEXT = "Mail a.b@c.example.com, x@y.z. IP 10.0.0.1 and 999.1.1.1.1 card 4111 1111 1111 1111 or 4111111111111112, +1 (555) 123-4567. IBAN GB82 WEST 1234 5698 7654 32. é ssn 123-45-6789 vs 123-45-6789."


def base_pii(text):
    out = []
    kinds = (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]"))
    for k, (kind, pattern) in enumerate(kinds):
        for m in re.finditer(pattern, text or ""):
            digits = re.sub(r"\D", "", m.group())
            if kind == "ip" and any(int(x) > 255 for x in m.group().split(".")) or kind == "card" and not (14 <= len(digits) <= 19 and pii.luhn(digits)) or kind == "phone" and not 10 <= len(digits) <= 15:
                continue
            out.append((m.start(), k, f"{kind}:{m.start()}:{m.end()}"))
    return sorted(out)


def test_pii_base_spans_match_the_patterns(spark):
    rng = random.Random(7)
    alphabet = "a1.@+-() 9é\n0%_5"
    rows = [(i, "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 200)))) for i in range(300)] + [(1000, PII_TEXT)] + AWKWARD
    got = sorted(((r["doc_id"] if r["doc_id"] is not None else -1, r["base_sha256"]) for r in pii.find_pii(docs_of(spark, rows)).collect()))
    want = sorted((i if i is not None else -1, hashlib.sha256(",".join(x[2] for x in base_pii(t)).encode()).hexdigest()) for i, t in rows)
    assert got == want


def test_pii_context_and_checksums():
    found = [(k, PII_TEXT[s:e]) for k, s, e, _ in pii.find_spans(PII_TEXT)]
    assert ("iban", "GB82 WEST 1234 5698 7654 32") in found
    assert ("card", "4111 1111 1111 1111") in found and not any("1112" in t for _, t in found)
    assert [t for k, t in found if k == "national"]
    assert not pii.find_spans("number 123-45-6789 of nothing")
    assert not pii.mod97("GB82 WEST 1234 5698 7654 33")


def test_pii_redaction(spark):
    out = pii.redact(spark.createDataFrame([(1, "to a@b.cd now"), (2, None)], "doc_id long, text string")).orderBy("doc_id").collect()
    assert [r["text"] for r in out] == ["to <email> now", None]


# --- 8: toxicity.


def labelled(spark, n=300):
    rng = random.Random(8)
    rows, labels = [], []
    for i in range(n):
        sentences = [prose(rng, 8).replace(".", "").replace("\n", "") + "." for _ in range(6)]
        bad = i % 4 == 0
        if bad:
            sentences[rng.randrange(6)] = f"you {rng.choice(['grmblx', 'snarfed'])} thing."
        rows.append((i, " ".join(sentences)))
        labels.append((i, int(bad)))
    return rows, spark.createDataFrame(labels + [(0, None), (None, 1)], "doc_id long, toxic int")


def test_toxicity_learns_and_locates(spark):
    rows, labels = labelled(spark)
    model = toxicity.train(docs_of(spark, rows), labels.where("doc_id % 3 != 0 or doc_id is null"))
    got = {r["doc_id"]: r for r in toxicity.score(docs_of(spark, rows + [(900, None), (901, ""), (902, ". ! \n")]).select("doc_id", "text"), model).collect()}
    texts = dict(rows)
    for i in range(0, 300, 3):
        assert (got[i]["tox_score"] >= 0.3) == (i % 4 == 0), i
        for s in got[i]["tox_sentences"]:
            assert re.search("grmblx|snarfed", texts[i][s["start"] : s["end"]])
    assert all(got[i]["tox_score"] == 0 for i in (900, 901))
    again = toxicity.train(docs_of(spark, rows), labels.where("doc_id % 3 != 0 or doc_id is null"))
    assert np.array_equal(model.weights, again.weights) and model.bias == again.bias


def test_toxicity_without_one_class(spark):
    rows, labels = labelled(spark, 20)
    none = toxicity.train(docs_of(spark, rows), labels.where("false"))
    one = toxicity.train(docs_of(spark, rows), labels.where("toxic = 0"))
    assert toxicity.score(docs_of(spark, rows), none).agg(F.max("tox_score")).first()[0] < 1e-6
    assert toxicity.score(docs_of(spark, rows), one).agg(F.max("tox_score")).first()[0] < 1e-6


# --- 9: secrets.


def base_secrets(text):
    out = []
    kinds = (("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), ("access", r"AKIA[A-Z0-9]+"), ("hex", r"[0-9a-f]+"))
    for k, (kind, pattern) in enumerate(kinds):
        for m in re.finditer(pattern, text or "", re.A):
            if len(m.group(2) if kind == "assign" else m.group()) >= (6, 20, 24)[k]:
                out.append((m.start(), k, f"{kind}:{m.start()}:{m.end()}"))
    return hashlib.sha256(",".join(x[2] for x in sorted(out)).encode()).hexdigest()


def test_secrets_match_the_patterns_and_the_ledger_grows(spark):
    rng = random.Random(9)
    bits = ["password", "Token", "api_key", "APIKEY", "=", ":", " ", '"', "abc123", "AKIA", "ABCDEFGHIJKLMNOP1", "0123456789abcdef01234567", "é", "\n", "secret", "x", "ghp_" + "a1" * 20]
    rows = [(i, "".join(rng.choice(bits) for _ in range(rng.randint(0, 12)))) for i in range(200)] + AWKWARD
    versions = docs_of(spark, rows)
    paths, ledger = secrets.scan(versions, "text", None, Stage(spark, "t"))
    told = F.array_join(F.transform(F.filter("found", lambda x: x["rank"] < 3), lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    got = sorted((str(r["doc_id"]), r["d"]) for r in paths.select("doc_id", F.sha2(told, 256).alias("d")).collect())
    assert got == sorted((str(i), base_secrets(t)) for i, t in rows)
    assert paths.where("exists(found, x -> x.kind = 'code_host')").count()
    size = ledger.count()
    assert size == len({t or "" for _, t in rows})
    more = docs_of(spark, rows[:20] + [(5000, "token=abcdefgh")])
    paths, grown = secrets.scan(more, "text", ledger, Stage(spark, "t"))
    assert grown.count() == size + 1 and paths.count() == 21 and paths.where("doc_id = 5000 and size(found) = 1").count() == 1


def test_secrets_of_a_very_long_text_take_linear_time(spark):
    text = " ".join(f"token=abc{i:06d}" for i in range(200_000))
    begun = time.time()
    paths, _ = secrets.scan(docs_of(spark, [(1, text), (2, "-----BEGIN " + "A " * 100_000), (3, None)]), "text", None, Stage(spark, "t"))
    got = {r["doc_id"]: r["found"] for r in paths.collect()}
    assert time.time() - begun < 30
    assert [(s["start"], s["end"]) for s in got[1]] == [(m.start(), m.end()) for m in re.finditer("token=abc[0-9]+", text)]
    assert got[2] == [] and got[3] == []


def test_secrets_query_reads_its_first_increment_from_the_ledger(spark, tmp_path):
    rows = [(i, f"password = secret{i % 7}00") for i in range(40)]
    docs_of(spark, rows).select("doc_id", "text").write.parquet(str(tmp_path / "documents.parquet"))
    got = {r["doc_id"]: (r["n_assign"], r["base_sha256"]) for r in secrets.op9_secrets(spark, str(tmp_path)).collect()}
    assert got == {i: (1, base_secrets(t)) for i, t in rows}


# --- 10: lines.


def brute_lines(rows, window=2, long_words=20):
    """Removed line numbers by document, straight from the definition."""
    seen, gone = set(), {}
    for i, t in sorted(rows):
        seq = [(p, x.strip(" ")) for p, x in enumerate((t or "").split("\n")) if x.strip(" ")]
        gone[i] = set()
        for k in range(len(seq) if len(seq) > 1 else 0):
            for size in (window, 1):
                run = seq[k : k + size]
                text = tuple(x for _, x in run)
                if len(run) == size and (size > 1 or len(text[0].split()) >= long_words):
                    if text in seen:
                        gone[i] |= {p for p, _ in run}
                    seen.add(text)
    return gone


def test_lines_match_brute_force(spark):
    rng = random.Random(10)
    pool = [f"line {i}" for i in range(12)] + ["", "  "]
    rows = [(i, "\n".join(rng.choice(pool) for _ in range(rng.randint(0, 14)))) for i in range(80)]
    rows += [(200, None), (201, ""), (202, "\n"), (203, "é\né\né\né")]
    got = {r["id"]: set(r["gone"]) for r in lines.repeated_lines(docs_of(spark, rows), Stage(spark, "t")).collect()}
    want = {i: g for i, g in brute_lines(rows).items() if g}
    assert got == want
    clean = {r["doc_id"]: r["text"] for r in lines.dedup_lines(docs_of(spark, rows), Stage(spark, "t")).collect()}
    for i, t in rows:
        left = [x for p, x in enumerate((t or "").split("\n")) if p not in want.get(i, set())]
        assert clean[i] == (t if i not in want else "\n".join(left))


@pytest.mark.parametrize("window", [2, 3, 5])
def test_lines_of_other_windows_and_long_lines(spark, window):
    rng = random.Random(window)
    pool = [f"line {i}" for i in range(5)] + [prose(rng, 25).replace("\n", " ") for _ in range(6)] + [prose(rng, 60).replace("\n", " "), ""]
    rows = [(i, "\n".join(rng.choice(pool) for _ in range(rng.randint(0, 16)))) for i in range(60)]
    got = {r["id"]: set(r["gone"]) for r in lines.repeated_lines(docs_of(spark, rows), Stage(spark, "t"), window=window).collect()}
    assert got == {i: g for i, g in brute_lines(rows, window).items() if g}


def test_lines_of_a_very_long_text_take_linear_time(spark):
    same, own = "\n".join(["a log line"] * 200_000), "\n".join(f"entry {i}" for i in range(200_000))
    begun = time.time()
    out = {r["doc_id"]: r["text"] for r in lines.dedup_lines(docs_of(spark, [(1, same), (2, own), (3, own + "\nmore")]), Stage(spark, "t")).collect()}
    assert out == {1: "a log line", 2: own, 3: "more"}
    assert time.time() - begun < 30


def test_lines_tell_null_ids_from_empty_ones(spark):
    docs = spark.createDataFrame([("", "a\nb"), (None, "a\nb"), (None, "c\nd")], "doc_id string, text string")
    out = sorted((str(r["doc_id"]), r["text"]) for r in lines.dedup_lines(docs, Stage(spark, "t")).collect())
    assert out == [("", "a\nb"), ("None", ""), ("None", "c\nd")]


def test_lines_with_repeated_rows_and_null_ids(spark):
    rows = [(None, "a\nb\nc"), (1, "a\nb\nc"), (1, "a\nb\nc"), (2, "x\na\nb\nc")]
    out = sorted((str(r["doc_id"]), r["text"]) for r in lines.dedup_lines(docs_of(spark, rows), Stage(spark, "t")).collect())
    assert out == [("1", "a\nb\nc"), ("1", "a\nb\nc"), ("2", "x"), ("None", "")]


# --- All: empty tables.


def test_empty_tables(spark):
    none = docs_of(spark, [(1, "x")]).where("false")
    items = spark.createDataFrame([(1, "some benchmark item text")], "item_id long, text string")
    frames = [
        minhash.near_duplicates(none), mixing.mix_sources(none), decontaminate.find_regions(none, items, out_col="r"), ngram.score_documents(none), passages.repeated_passages(none), pii.find_pii(none),
        secrets.scan(none, "text", None, Stage(spark, "t"))[0], lines.dedup_lines(none, Stage(spark, "t")), toxicity.score(none, toxicity.Model(np.zeros(toxicity.PLACES, np.float32), 0.0)),
        embeddings.near_duplicate_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>")),
    ]
    assert [f.count() for f in frames] == [0] * len(frames)
    assert decontaminate.decontaminate(docs_of(spark, [(1, "x")]), items.where("false")).count() == 1


def test_pipeline_stages_keep_columns_and_drop_what_they_should(spark, tmp_path):
    rows, labels = labelled(spark)
    rng = random.Random(11)
    item = prose(rng, 25)
    rows += [(400, f"{prose(rng, 30)} {item} {prose(rng, 20)}"), (401, rows[1][1]), (402, None), (None, "no id here")]
    columns = ["doc_id", "text", "lang", "source", "n_chars"]
    docs_of(spark, rows).select(columns).write.parquet(str(tmp_path / "documents.parquet"))
    labels.withColumn("quality", F.lit(1)).write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    docs, stage = spark.read.parquet(str(tmp_path / "documents.parquet")), Stage(spark, "t")
    held = {}
    for name, step in corpus_pipeline.STAGES:
        docs = stage.put(step(spark, docs, str(tmp_path)), name)
        held[name] = {r["doc_id"] for r in docs.collect()}
        if name != "mixing":
            assert docs.columns == columns
    everything = {i for i, _ in rows}
    assert held["toxicity"] == {i for i in everything if i is None or i >= 300 or i % 4}
    assert held["line_dedup"] == held["toxicity"]
    assert held["near_dedup"] == held["line_dedup"] - {401}
    assert held["decontamination"] == held["near_dedup"] - {400}
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == len(held["mixing"])
