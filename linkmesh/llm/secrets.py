"""Secrets in texts, through an incremental ledger of blobs. DataFrame functions only.

Every version of every path is content-addressed: its blob is the SHA-256 of its text. The
ledger is a table of (blob, rule_version, found) for all pairs scanned so far. A scan
addresses the versions, keeps one text for each blob that the ledger lacks under the
current rules, scans only those, appends the outcome (also where nothing was found) and
joins the ledger back to all paths. A text that a third of all paths share is scanned once.

The offsets of matches come from splitting the text by the pattern: a match begins after
all pieces and matches before it, by a running sum over the matches of one blob, so the work
is linear in a text's matches. Offsets count code points, the end is exclusive. A null text
counts as empty and shares the blob of the empty text.
"""

from __future__ import annotations

import hashlib
from functools import reduce
from typing import NamedTuple

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkmesh.llm.common import remainder, table
from linkmesh.staging import Stage


class Rule(NamedTuple):
    """kind; pattern (Java); the group that holds the secret; its least length; any_of: literals one of which each match holds."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1
    any_of: tuple[str, ...] = ()


#: Fixed patterns. The first three are the base; failing matches are dropped without another try.
BASE_RULES = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6, (":", "=")),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20, ("AKIA",)),
    Rule("hex", r"[0-9a-f]{24,}", 0, 24),
)
MORE_RULES = (
    Rule("private_key", r"-----BEGIN (?:[A-Z0-9]{1,16} ){0,4}PRIVATE KEY-----", 0, 1, ("PRIVATE KEY-----",)),
    Rule("code_host", r"\bgh[pousr]_[A-Za-z0-9]{36,}", 0, 40, ("ghp_", "gho_", "ghu_", "ghs_", "ghr_")),
    Rule("chat", r"\bxox[abprs]-[A-Za-z0-9-]{10,}", 0, 15, ("xox",)),
    Rule("signed", r"\beyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}", 0, 36, ("eyJ",)),
    Rule("cloud_key", r"\bAIza[A-Za-z0-9_-]{35}", 0, 39, ("AIza",)),
)
RULES = BASE_RULES + MORE_RULES
FOUND = "array<struct<start:int,rank:int,kind:string,end:int>>"
MATCHES = "array<struct<rank:int,k:int,gap:int,wide:int,value:int>>"


def rule_version(rules: tuple[Rule, ...] = RULES) -> str:
    return hashlib.sha256(repr(rules).encode()).hexdigest()[:16]


def _matches(text: Column, rule: Rule, rank: int) -> Column:
    """All matches of one rule in order: (rank, k, gap before it, wide, length of the secret)."""
    none = F.array().cast(MATCHES)
    hits = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(0))
    values = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(rule.group)) if rule.group else hits
    pieces = F.slice(F.split(text, rule.pattern, -1), 1, F.size(hits))
    wide = F.zip_with(hits, values, lambda h, v: F.struct(F.length(h).alias("wide"), F.length(v).alias("value")))
    steps = F.zip_with(pieces, wide, lambda p, w: F.struct(F.length(p).alias("gap"), w["wide"].alias("wide"), w["value"].alias("value")))
    told = F.transform(steps, lambda s, k: F.struct(F.lit(rank).alias("rank"), k.alias("k"), s["gap"].alias("gap"), s["wide"].alias("wide"), s["value"].alias("value")))
    all_of = F.when(text.rlike(rule.pattern), told).otherwise(none)
    if rule.any_of:
        held = reduce(lambda a, b: a | b, [F.contains(text, F.lit(word)) for word in rule.any_of])
        return F.when(held, all_of).otherwise(none)
    return all_of


def found(blobs: DataFrame, stage: Stage, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(blob, found) of (blob, text): accepted matches, by start and then by the rules' order."""
    text = F.col("text")
    held = stage.put(blobs.select("blob", F.concat(*[_matches(text, r, i) for i, r in enumerate(rules)]).alias("m")), "matches")
    each = held.where(F.size("m") > 0).select("blob", F.explode("m").alias("m")).select("blob", "m.*")
    past = Window.partitionBy("blob", "rank").orderBy("k").rowsBetween(Window.unboundedPreceding, 0)
    each = each.withColumn("end", F.sum(F.col("gap") + F.col("wide")).over(past).cast("int"))
    least = F.element_at(F.array(*[F.lit(r.least) for r in rules]), F.col("rank") + 1)
    kind = F.element_at(F.array(*[F.lit(r.kind) for r in rules]), F.col("rank") + 1)
    spans = each.where(F.col("value") >= least).select("blob", F.struct((F.col("end") - F.col("wide")).alias("start"), "rank", kind.alias("kind"), "end").alias("span"))
    spans = spans.groupBy("blob").agg(F.array_sort(F.collect_list("span")).cast(FOUND).alias("found"))
    return held.select("blob").join(spans, "blob", "left").select("blob", F.coalesce("found", F.array().cast(FOUND)).alias("found"))


def scan(versions: DataFrame, text_col: str, ledger: DataFrame | None, stage: Stage, rules: tuple[Rule, ...] = RULES) -> tuple[DataFrame, DataFrame]:
    """Scan the blobs of ``versions`` that ``ledger`` lacks under these rules.

    Returns (paths, ledger): paths has the columns of ``versions`` but the text, plus
    ``blob`` and ``found``; ledger holds the old pairs and the new ones. Without versions
    both are as before. Columns of ``versions`` named like the added ones are renamed by
    the caller beforehand.
    """
    version = rule_version(rules)
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    # Copies combine before the shuffle; the ledger is asked for one row of each blob.
    blobs = versions.select(F.sha2(text, 256).alias("blob"), text.alias("text")).groupBy("blob").agg(F.first("text").alias("text"))
    if ledger is not None:
        blobs = blobs.join(ledger.where(F.col("rule_version") == version).select("blob"), "blob", "left_anti")
    fresh = stage.put(found(blobs, stage, rules).select("blob", F.lit(version).alias("rule_version"), "found"), "ledger")
    book = fresh if ledger is None else ledger.select("blob", "rule_version", F.col("found").cast(FOUND)).unionByName(fresh)
    now = book.where(F.col("rule_version") == version).select("blob", "found")
    addressed = versions.withColumn("blob", F.sha2(text, 256)).drop(text_col)
    return addressed.join(now, "blob", "left"), book


def op9_secrets(spark, sf_dir: str) -> DataFrame:
    """Secrets in every text of ``documents``, scanned in two increments of the ledger.

    The first increment sees the versions whose crc32(doc_id as text) is even; the second
    sees all, scans the blobs that the ledger lacks and joins the findings to all paths.
    """
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    stage = Stage(spark, "secrets")
    _, ledger = scan(docs.where(remainder("doc_id", 2) == 0), "text", None, stage)
    paths, _ = scan(docs, "text", ledger, stage)
    told = lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))
    base = F.filter("found", lambda x: x["rank"] < len(BASE_RULES))
    of_rank = lambda i: lambda x: x["rank"] == i
    counts = [F.size(F.filter("found", of_rank(i))).cast("long").alias(f"n_{r.kind}") for i, r in enumerate(BASE_RULES)]
    return paths.select("doc_id", *counts, F.sha2(F.array_join(F.transform(base, told), ","), 256).alias("base_sha256"), F.array_join(F.transform("found", told), ",").alias("spans"))
