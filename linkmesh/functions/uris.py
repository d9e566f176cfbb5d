"""Namespace prefixes of URIs, as inlined column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def prefix_of(uri: Column, rule: str = "last_sep", pattern: str | None = None, width: int = 3) -> Column:
    """The namespace of a URI.

    last_sep: up to and with the last '/', '#' or ':' (empty if there is none); host: the
    host of a URL; first: the first ``width`` characters; regex: the first group of
    ``pattern``.
    """
    if rule == "last_sep":
        return F.regexp_extract(uri, r"^(.*[/#:])", 1)
    if rule == "host":
        return F.parse_url(uri, F.lit("HOST"))
    if rule == "first":
        return F.substring(uri, 1, width)
    if rule == "regex" and pattern:
        return F.regexp_extract(uri, pattern, 1)
    raise ValueError(f"unknown prefix rule {rule!r}")
