"""Personal data: patterns propose spans, validators confirm them, context adjusts a score.

Kinds and how they are confirmed:

* email, ip (parts at most 255), card (14-19 digits, Luhn) and phone (+ and 10-15 digits)
  are accepted once confirmed, whatever stands around them;
* iban (country, mod-97) is accepted on its checksum;
* national (ddd-dd-dddd, no void group) and local_phone (ten digits in groups, no plus)
  have no checksum: their base score is low, and they are accepted only where a context
  word within 40 characters lifts the score over the threshold.

Every proposed span has a score; ``find_spans`` gives all accepted ones. Null and empty
texts have no spans. Offsets count code points, the end is exclusive.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from linkmesh.llm import tokens
from linkmesh.shipping import ship

KINDS = ("email", "ip", "card", "phone", "iban", "national", "local_phone")
BASE = KINDS[:4]
_ORDER = {k: i for i, k in enumerate(KINDS)}
_LOCAL_END = re.compile(r"[A-Za-z0-9._%+-]+\Z")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9][0-9.]*")
_IP = re.compile(r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_IBAN = re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])")
_NATIONAL = re.compile(r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])")
_LOCAL_PHONE = re.compile(r"(?<![0-9+.-])\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9.-])")
_NOT_LOCAL = re.compile(r"[^A-Za-z0-9._%+-]")
CONTEXT = {
    "national": re.compile(r"\b(?:ssn|social security|national id|tax id|steuernummer|dni|nir)\b", re.I),
    "local_phone": re.compile(r"\b(?:phone|tel|telephone|call|mobile|cell|fax|telefon|téléphone|teléfono)\b", re.I),
    "card": re.compile(r"\b(?:card|visa|mastercard|amex|credit|karte|carte|tarjeta)\b", re.I),
    "iban": re.compile(r"\b(?:iban|account|bank|konto|compte|cuenta)\b", re.I),
    "phone": re.compile(r"\b(?:phone|tel|telephone|call|mobile|cell|fax|telefon|téléphone|teléfono)\b", re.I),
    "email": re.compile(r"\b(?:e-?mail|contact|write|kontakt|correo|courriel)\b", re.I),
    "ip": re.compile(r"\b(?:ip|address|host|server|adresse|dirección)\b", re.I),
}
#: Score of a confirmed span without context.
PRIOR = {"email": 0.9, "ip": 0.7, "card": 0.8, "phone": 0.7, "iban": 0.9, "national": 0.3, "local_phone": 0.3}
NEAR = 40
LIFT = 0.3


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        v = ord(d) - 48
        if i % 2:
            v = v * 2 - 9 * (v > 4)
        total += v
    return total % 10 == 0


def mod97(iban: str) -> bool:
    s = iban.replace(" ", "")
    if not 15 <= len(s) <= 34:
        return False
    return int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches: the part before an @ is the whole run of its characters."""
    done, at = 0, text.find("@")
    while at >= 0:
        low = at
        while True:  # walk left in steps, so that a long text is not copied
            step = max(done, low - 64)
            run = _LOCAL_END.search(text[step:low])
            low = step + run.start() if run else low
            if run is None or run.start() or step == done:
                break
        end = at + 1
        if low < at and (m := _DOMAIN.match(text, at + 1)):
            end = done = m.end()
            yield low, end
        at = text.find("@", end)


def _ips(text: str) -> Iterator[tuple[int, int]]:
    for run in _DOTTED.finditer(text):
        part = run.group()
        if part.count(".") >= 3:
            for m in _IP.finditer(part):
                yield run.start() + m.start(), run.start() + m.end()


def propose(text: str) -> Iterator[tuple[str, int, int]]:
    """Spans that have the form of a kind and pass its validator."""
    for s, e in _emails(text):
        yield "email", s, e
    for s, e in _ips(text):
        if all(len(x.lstrip("0")) <= 3 and int(x.lstrip("0") or "0") <= 255 for x in text[s:e].split(".")):
            yield "ip", s, e
    for m in _CARD.finditer(text):
        digits = m.group().replace(" ", "").replace("-", "")
        if 14 <= len(digits) <= 19 and luhn(digits):
            yield "card", m.start(), m.end()
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 10 <= sum(c.isdigit() for c in m.group()) <= 15:
                yield "phone", m.start(), m.end()
    for m in _IBAN.finditer(text):
        if mod97(m.group()):
            yield "iban", m.start(), m.end()
    for m in _NATIONAL.finditer(text):
        a, b, c = m.group().split("-")
        if a not in ("000", "666") and a < "900" and b != "00" and c != "0000":
            yield "national", m.start(), m.end()
    for m in _LOCAL_PHONE.finditer(text):
        yield "local_phone", m.start(), m.end()


def find_spans(text: str | None, threshold: float = 0.5) -> list[tuple[str, int, int, float]]:
    """Accepted spans as (kind, start, end, score), by start and then kind.

    A context word near the span adds to its score. Base kinds are accepted whenever they
    are confirmed; others need the threshold and must not overlap an accepted base span.
    """
    if not text:
        return []
    found, taken = [], []
    for kind, s, e in propose(text):
        score = PRIOR[kind]
        if CONTEXT[kind].search(text, max(0, s - NEAR), s) or CONTEXT[kind].search(text, e, min(len(text), e + NEAR)):
            score = min(1.0, score + LIFT)
        if kind in BASE:
            taken.append((s, e))
        elif score < threshold or any(a < e and s < b for a, b in taken):
            continue
        found.append((kind, s, e, score))
    return sorted(found, key=lambda x: (x[1], _ORDER[x[0]]))


def digest(spans: list[tuple[str, int, int, float]]) -> tuple[list[int], str, str]:
    """Counts of the base kinds, the base spans' SHA-256, and all spans as text."""
    told = [f"{k}:{s}:{e}" for k, s, e, _ in spans]
    base = ",".join(t for t, x in zip(told, spans) if x[0] in BASE)
    return [sum(x[0] == k for x in spans) for k in BASE], hashlib.sha256(base.encode()).hexdigest(), ",".join(told)


SPANS = "array<struct<kind:string,start:int,end:int,score:double>>"


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """One row per document: id, digest columns, and ``found`` (spans with scores).

    Null ids and repeated rows pass through; other columns are not read.
    """
    ship(docs.sparkSession)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind_type = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32()), ("score", pa.float64())]))
        for batch in batches:
            rows = [find_spans(t.as_py(), threshold) for t in batch.column(1)]
            told = [digest(r) for r in rows]
            cols = [batch.column(0)] + [pa.array([d[0][k] for d in told], pa.int64()) for k in range(4)]
            cols += [pa.array([d[1] for d in told], pa.string()), pa.array([d[2] for d in told], pa.string())]
            cols.append(pa.array([[{"kind": k, "start": s, "end": e, "score": v} for k, s, e, v in r] for r in rows], kind_type))
            yield pa.RecordBatch.from_arrays(cols, names=["id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "found"])

    kind = docs.schema[id_col].dataType.simpleString()
    out = docs.select(docs[id_col].alias("id"), docs[text_col].cast("string").alias("text")).mapInArrow(tokens.lean(scan), f"id {kind}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, found {SPANS}")
    return out.withColumnRenamed("id", id_col)


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """The documents with every accepted span replaced by its kind in angle brackets."""
    ship(docs.sparkSession)
    names = docs.columns
    place = names.index(text_col)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for t in batch.column(place):
                text = t.as_py()
                end = len(text or "")
                for kind, s, e, _ in reversed(find_spans(text, threshold)):
                    if e <= end:
                        text, end = f"{text[:s]}<{kind}>{text[e:]}", s
                out.append(text)
            yield batch.set_column(place, batch.schema.field(place), pa.array(out, batch.column(place).type))

    return docs.mapInArrow(tokens.lean(scan), docs.schema)


def op7_pii(spark, sf_dir: str) -> DataFrame:
    """Personal data in every text of ``documents``."""
    from linkmesh.llm.common import table

    return find_pii(table(spark, sf_dir, "documents")).drop("found")
