"""Toxicity by multiple-instance learning: sentences are scored, documents are labelled.

A sentence is a run of words up to a full stop, exclamation or question mark or line end.
Its features are its distinct words and their beginnings (4 and 5 bytes), hashed to a fixed
number of places. A logistic unit gives each sentence a probability; a document is toxic
unless all its sentences are clean (noisy-or). Only document labels are known: the gradient
of the document's likelihood says which sentences to blame.

The model is fitted on a bounded sample: at most ``per_class`` labelled documents of each
class, those with the smallest seeded hash of their id. Weights restore the class shares
of all labelled training rows. All other work covers every document. The model is one
vector of fixed length, which is all that is sent to the executors.

Null, empty and wordless texts have no sentences and score 0. Without labelled rows of both
classes every other text scores the share of toxic labels, 0 without labels. Labels that
repeat an id count once, toxic if any is.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.llm import tokens
from linkmesh.llm.common import remainder, table
from linkmesh.llm.mixing import spread
from linkmesh.shipping import ship
from linkmesh.staging import Stage

PLACES = 1 << 20
THRESHOLD = 0.3
PER_CLASS = 3000
FEATURES = 20_000
_STOPS = b".!?\n"
_EDGE = b".,;:!?\"'()[]"


class Model(NamedTuple):
    weights: np.ndarray
    bias: float


def _flags(of: bytes) -> np.ndarray:
    out = np.zeros(256, dtype=bool)
    out[list(of)] = True
    return out


def sentence_features(part: tokens.Slice) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of a slice: document and sentence of each word, its three features, and its bounds.

    Sentences are numbered through the slice; those of different documents differ.
    """
    prefix = tokens.prefix_hash(part.data)
    w = tokens.words(part, prefix)
    start, end = w.start.copy(), w.end.copy()
    edge = _flags(_EDGE)
    for _ in range(2):
        cut = (end - start > 1) & edge[part.data[end - 1]]
        end[cut] -= 1
        cut = (end - start > 1) & edge[part.data[start]]
        start[cut] += 1
    doc = np.repeat(np.arange(len(part.bounds) - 1), np.diff(w.first))
    stops = np.concatenate([[0], np.cumsum(_flags(_STOPS)[part.data])])
    sentence = stops[w.start] + doc
    kinds = [tokens.range_hash(prefix, start, end)]
    for size, salt in ((4, 0x5851F42D4C957F2D), (5, 0x14057B7EF767814F)):
        kinds.append(tokens.range_hash(prefix, start, np.minimum(end, start + size)) * np.uint64(salt))
    places = np.stack([(tokens.mix(k) >> np.uint64(44)).astype(np.int32) for k in kinds], axis=1)
    return doc, sentence, places, np.stack([w.start, w.end], axis=1)


def _distinct(sentence: np.ndarray, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (sentence, place) pairs, in order."""
    pair = np.unique((sentence.astype(np.int64)[:, None] << 20 | places).ravel())
    return pair >> 20, (pair & (PLACES - 1)).astype(np.int32)


def fit(docs: list[tuple[int, np.ndarray, np.ndarray]], start: np.ndarray, share: float, rounds: int = 150, rate: float = 0.1, decay: float = 1e-4) -> tuple[np.ndarray, float]:
    """Weights of the chosen features and the bias, by Adam on all documents at once.

    ``docs`` has (label, sentence, feature) of each document, its pairs of a sentence and
    the number of a chosen feature; every sentence of it is named in ``sentence``, with
    feature -1 where it has none. ``start`` holds first weights.
    """
    labels = np.array([d[0] for d in docs], dtype=np.float64)
    n0, n1 = (labels == 0).sum(), (labels == 1).sum()
    sent, place, owner, at = [], [], [], 0
    for i, (_, s, f) in enumerate(docs):
        names, code = np.unique(s, return_inverse=True)
        sent.append(code[f >= 0] + at)
        place.append(f[f >= 0])
        owner.append(np.full(len(names), i))
        at += len(names)
    sent, place, owner = np.concatenate(sent), np.concatenate(place), np.concatenate(owner)
    cost = np.where(labels == 1, share / n1, (1 - share) / n0) * len(docs)
    theta = np.append(start, -5.0)
    m = v = np.zeros_like(theta)
    for t in range(1, rounds + 1):
        z = theta[-1] + np.bincount(sent, weights=theta[place], minlength=at)
        clean = np.logaddexp(0, z)
        unit = 1 / (1 + np.exp(-np.clip(z, -40, 40)))
        safe = np.exp(-np.bincount(owner, weights=clean, minlength=len(docs)))
        toxic = np.maximum(1 - safe, 1e-9)
        slope = np.where(labels == 1, -np.minimum(safe / toxic, 50), 1.0) * cost
        dz = slope[owner] * unit
        grad = np.append(np.bincount(place, weights=dz[sent], minlength=len(start)) / len(docs) + decay * theta[:-1], dz.sum() / len(docs))
        m = 0.9 * m + 0.1 * grad
        v = 0.999 * v + 0.001 * grad * grad
        theta = theta - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return theta[:-1], float(theta[-1])


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", per_class: int = PER_CLASS, seed: int = 8) -> Model:
    """Fit a model to the labelled documents; ``labels`` holds the training rows only.

    The sample is staged once. Documents of each class are counted by feature on the
    executors; the ``FEATURES`` with the strongest contrast are chosen, and only those are
    gathered from the sample for the fit.
    """
    spark = docs.sparkSession
    ship(spark)
    stage = Stage(spark, "toxicity")
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("id")).agg(F.max((F.col(label_col) != 0).cast("int")).alias("label"))
    counts = {r["label"]: r["n"] for r in known.groupBy("label").agg(F.count("*").alias("n")).collect()}
    share = counts.get(1, 0) / max(1, sum(counts.values()))
    picked = known.withColumn("u", spread(seed, "id"))
    some = picked.where("label = 1").orderBy("u", "id").limit(per_class).unionAll(picked.where("label = 0").orderBy("u", "id").limit(per_class))
    sample = docs.select(docs[id_col].alias("id"), docs[text_col].cast("string").alias("text")).join(F.broadcast(some), "id").select("u", "text", "label")
    sample = stage.put(sample, "sample")
    found = {r["label"]: r["n"] for r in sample.groupBy("label").agg(F.count("*").alias("n")).collect()}
    n0, n1 = found.get(0, 0), found.get(1, 0)
    weights = np.zeros(PLACES, np.float32)
    if not n0 or not n1:
        odds = np.log(share / (1 - share)) if 0 < share < 1 else (-40.0 if share <= 0 else 40.0)
        return Model(weights, float(odds))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros((2, PLACES), np.int32)
        for batch in batches:
            labels = batch.column(2).to_numpy()
            for part in tokens.slices(batch.column(1)):
                doc, _, places, _ = sentence_features(part)
                at = np.searchsorted(doc, np.arange(len(part.bounds)))
                for i, (lo, hi) in enumerate(zip(at[:-1], at[1:])):
                    seen[labels[part.row + i], np.unique(places[lo:hi])] += 1
        some = np.flatnonzero(seen.any(axis=0))
        for at in range(0, len(some), 50_000):
            own = some[at : at + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(own.astype(np.int32)), pa.array(seen[0, own]), pa.array(seen[1, own])], names=["place", "c0", "c1"])

    per = sample.select("u", "text", "label").mapInArrow(tokens.lean(count), "place int, c0 int, c1 int").groupBy("place").agg(F.sum("c0").alias("c0"), F.sum("c1").alias("c1"))
    p0, p1 = (F.col("c0") + 0.5) / (n0 + 1), (F.col("c1") + 0.5) / (n1 + 1)
    pool = (F.col("c0") + F.col("c1") + 0.5) / (n0 + n1 + 1)
    contrast = F.pow(p1 - p0, 2) / (pool * (1 - F.least(pool, F.lit(1 - 1e-9))) * (1 / n0 + 1 / n1))
    best = per.withColumns({"contrast": contrast, "start": F.log(p1 / p0)}).where("contrast > 10 and c0 + c1 >= 2")
    chosen = best.orderBy(F.desc("contrast"), "place").limit(FEATURES).select("place", "start").collect()
    places = np.array([r["place"] for r in chosen], np.int64)
    start = np.clip(np.array([r["start"] for r in chosen], np.float64), -1, 3)
    slots = spark.sparkContext.broadcast(places.astype(np.int32).tobytes())

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.frombuffer(slots.value, np.int32)
        slot = np.full(PLACES, -1, np.int32)
        slot[held] = np.arange(len(held))
        for batch in batches:
            sents, features = [], []
            for part in tokens.slices(batch.column(1)):
                doc, sentence, found, _ = sentence_features(part)
                at = np.searchsorted(doc, np.arange(len(part.bounds)))
                for lo, hi in zip(at[:-1], at[1:]):
                    s, f = _distinct(sentence[lo:hi] - (sentence[lo] if hi > lo else 0), found[lo:hi])
                    f = slot[f]
                    every = np.unique(s)
                    s, f = np.concatenate([s[f >= 0], every]), np.concatenate([f[f >= 0], np.full(len(every), -1)])
                    sents.append(s.astype(np.int32).tobytes())
                    features.append(f.astype(np.int32).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(sents, pa.binary()), pa.array(features, pa.binary())], names=["u", "label", "s", "f"])

    rows = sample.mapInArrow(tokens.lean(gather), "u long, label int, s binary, f binary").collect()
    rows.sort(key=lambda r: (r["u"], r["s"], r["f"]))
    weights[places], bias = fit([(r["label"], np.frombuffer(r["s"], np.int32), np.frombuffer(r["f"], np.int32)) for r in rows], start, share)
    stage.drop(sample)
    return Model(weights, bias)


def score(docs: DataFrame, model: Model, text_col: str = "text", threshold: float = THRESHOLD, score_col: str = "tox_score", spans_col: str = "tox_sentences", keep_text: bool = False) -> DataFrame:
    """All columns of ``docs``, the text only on demand, with ``score_col`` and ``spans_col``, which must be new.

    The spans are the sentences at or over ``threshold``, as (start, end, score) with
    offsets in code points, the end exclusive.
    """
    spark = docs.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast((model.weights.tobytes(), model.bias))
    names = [c for c in docs.columns if keep_text or c != text_col]
    place = names.index(text_col) if keep_text else len(names)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, bias = np.frombuffer(sent.value[0], np.float32), sent.value[1]
        span = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("score", pa.float64())]))
        for batch in batches:
            scores, spans = [], []
            for part in tokens.slices(batch.column(place)):
                doc, sentence, places, bounds = sentence_features(part)
                n = len(part.bounds) - 1
                # Only features with a weight count, and sentences come in order.
                weighty = weights[places] != 0
                pair = np.unique((sentence.astype(np.int64)[:, None] << 20 | places)[weighty])
                total = np.bincount(pair >> 20, weights=weights[pair & (PLACES - 1)].astype(np.float64), minlength=sentence[-1] + 1 if len(sentence) else 0)
                first = np.flatnonzero(np.diff(sentence, prepend=-1))
                ids = sentence[first]
                owner = doc[first]
                z = total[ids] + bias
                clean = np.bincount(owner, weights=np.logaddexp(0, z), minlength=n)
                scores.append(-np.expm1(-clean))
                p = 1 / (1 + np.exp(-np.clip(z, -40, 40)))
                chars = np.concatenate([[0], np.cumsum((part.data & 0xC0) != 0x80)])
                last = np.append(first[1:], len(sentence))[: len(first)] - 1
                own: list[list[dict]] = [[] for _ in range(n)]
                for k in np.flatnonzero(p >= threshold):
                    o = owner[k]
                    zero = chars[part.bounds[o]]
                    own[o].append({"start": int(chars[bounds[first[k], 0]] - zero), "end": int(chars[bounds[last[k], 1]] - zero), "score": float(p[k])})
                spans += own
            flat = np.concatenate(scores) if scores else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(names)], pa.array(flat, pa.float64()), pa.array(spans, span)], names=[*names, score_col, spans_col])

    kept = "".join(f"`{c}` {docs.schema[c].dataType.simpleString()}, " for c in names)
    return docs.select(*names, *([] if keep_text else [F.col(text_col).cast("string")])).mapInArrow(tokens.lean(scan), f"{kept}`{score_col}` double, `{spans_col}` array<struct<start:int,end:int,score:double>>")


def trained(spark, sf_dir: str) -> Model:
    """The model of the labelled training rows of the given tables."""
    labels = table(spark, sf_dir, "labels").where(remainder("doc_id", 4) != 2)
    return train(table(spark, sf_dir, "documents"), labels)


def op8_toxicity(spark, sf_dir: str) -> DataFrame:
    """Score every text of ``documents``."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = score(docs, trained(spark, sf_dir))
    return out.select("doc_id", (remainder("doc_id", 4) == 2).alias("held_out"), F.col("tox_score").alias("score"), (F.col("tox_score") >= THRESHOLD).cast("int").alias("predicted"), "tox_sentences")
