"""Sets of datasets as bit masks.

``long`` holds up to 63 datasets in one BIGINT and stays in generated code; ``words`` holds
more in a struct of BIGINTs, or beyond ``MOST_WORDS`` of them in a sorted array of those that
are not zero, with their numbers; ``ids`` is a sorted array of dataset numbers (a posting list),
for very many datasets of which an element has few. Bits are numbered from 0 in the order
of the dataset ids.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StructType

LONG_BITS = 63
#: Words of a mask that are columns of their own; with more, only words that are not zero are kept.
MOST_WORDS = 64


def bit(position: Column | int) -> Column:
    position = F.lit(position) if isinstance(position, int) else position
    return F.call_function("shiftleft", F.lit(1).cast("long"), position.cast("int"))


def mask_of(bits: list[int] | tuple[int, ...]) -> int:
    return reduce(lambda a, b: a | 1 << b, bits, 0)


def collect_mask(position: Column) -> Column:
    """Aggregate: the mask of all positions of a group, in a fixed buffer of 8 bytes."""
    return F.bit_or(bit(position))


def includes(mask: Column, other: Column | int) -> Column:
    """Whether ``mask`` is a superset of ``other``."""
    other = F.lit(other).cast("long") if isinstance(other, int) else other
    return mask.bitwiseAND(other) == other


def card(mask: Column) -> Column:
    return F.bit_count(mask)


def positions(mask: Column, n: int = LONG_BITS) -> Column:
    """Ascending array of the positions that are set."""
    every = F.array(*[F.lit(i) for i in range(n)])
    return F.filter(every, lambda i: F.call_function("getbit", mask, i) == 1)


def as_ids(mask: Column, ids: list[int]) -> Column:
    """Comma-joined dataset ids of a mask; ``ids`` lists them by position."""
    names = F.array(*[F.when(F.call_function("getbit", mask, F.lit(i)) == 1, F.lit(str(d))) for i, d in enumerate(ids)])
    return F.array_join(names, ",")


def as_text(mask: Column, n: int) -> Column:
    """Digits of a mask, the first dataset leftmost."""
    return F.reverse(F.lpad(F.conv(mask.cast("string"), 10, 2), n, "0"))


def subsets(mask: Column, max_level: int | None = None, n: int = LONG_BITS) -> Column:
    """Array of all subsets of a mask, with at most ``max_level`` members."""
    start = F.array(F.lit(0).cast("long"))

    def widen(acc: Column, i: Column) -> Column:
        more = F.transform(acc, lambda y: y.bitwiseOR(bit(i)))
        return F.concat(acc, more if max_level is None else F.filter(more, lambda y: F.bit_count(y) <= max_level))

    return F.aggregate(positions(mask, n), start, widen)


class MaskCodec:
    """Build and test masks of one encoding for ``n`` datasets."""

    def __init__(self, n: int, encoding: str | None = None):
        self.n = n
        self.encoding = encoding or ("long" if n <= LONG_BITS else "words")
        if self.encoding == "long" and n > LONG_BITS:
            raise ValueError(f"{n} datasets need the words or ids encoding")
        self.words = math.ceil(n / LONG_BITS)

    def build(self, rows: DataFrame, element: str, position: str) -> DataFrame:
        """(element, mask, card) of rows (element, position)."""
        if self.encoding == "long":
            out = rows.groupBy(element).agg(collect_mask(F.col(position)).alias("mask"))
            return out.withColumn("card", F.bit_count("mask"))
        if self.encoding == "ids":
            out = rows.groupBy(element).agg(F.sort_array(F.collect_set(position)).alias("mask"))
            return out.withColumn("card", F.size("mask"))
        zero = F.lit(0).cast("long")
        if self.words > MOST_WORDS:
            word = F.floor(F.col(position) / LONG_BITS).cast("int").alias("word")
            held = rows.groupBy(element, word).agg(collect_mask(F.col(position) % LONG_BITS).alias("bits"))
            out = held.groupBy(element).agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("mask"), F.sum(F.bit_count("bits")).cast("int").alias("card"))
            return out.select(element, "mask", "card")
        parts = [F.coalesce(F.bit_or(F.when(F.floor(F.col(position) / LONG_BITS) == w, bit(F.col(position) % LONG_BITS))), zero).alias(f"w{w}") for w in range(self.words)]
        out = rows.groupBy(element).agg(*parts)
        names = [f"w{w}" for w in range(self.words)]
        return out.select(element, F.struct(*names).alias("mask"), reduce(lambda a, b: a + b, [F.bit_count(x) for x in names]).alias("card"))

    def includes(self, mask: Column, members: list[int]) -> Column:
        """Whether a mask holds all these positions."""
        if self.encoding == "long":
            return includes(mask, mask_of(members))
        if self.encoding == "ids":
            return F.size(F.array_intersect(mask, F.array(*[F.lit(m) for m in members]))) == len(set(members))
        wanted = {w: mask_of([m % LONG_BITS for m in members if m // LONG_BITS == w]) for w in range(self.words)}
        if self.words > MOST_WORDS:
            def held(w: int, m: int) -> Column:
                return F.exists(mask, lambda x: (x["word"] == w) & includes(x["bits"], m))

            return reduce(lambda a, b: a & b, [held(w, m) for w, m in wanted.items() if m], F.lit(True))
        tests = [includes(mask[f"w{w}"], m) for w, m in wanted.items()]
        return reduce(lambda a, b: a & b, tests)


def word(index: DataFrame, number: int, mask: str = "mask") -> Column:
    """One word of the masks of an index, of any encoding by words; 0 where there is none."""
    kind, zero = index.schema[mask].dataType, F.lit(0).cast("long")
    if isinstance(kind, ArrayType):
        return F.coalesce(F.get(F.filter(mask, lambda x: x["word"] == number), F.lit(0))["bits"], zero)
    if isinstance(kind, StructType):
        return F.col(mask)[f"w{number}"] if number < len(kind.fields) else zero
    return F.col(mask) if number == 0 else zero


def with_bits(occurrences: DataFrame) -> DataFrame:
    """Datasets and their positions: (dataset_id, bit), numbered by id."""
    ids = occurrences.select("dataset_id").distinct()
    return ids.withColumn("bit", F.row_number().over(Window.orderBy("dataset_id")) - 1)
