"""Node keys: a deterministic name of a mapping, made of its variables' values."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def bound_mask(cols: list[Column]) -> Column:
    """One character for each column: 1 if bound."""
    return F.concat(*[F.when(c.isNull(), "0").otherwise("1") for c in cols]) if cols else F.lit("")


def _uri(c: Column) -> Column:
    return F.regexp_replace(F.regexp_replace(F.url_encode(c.cast("string")), r"\+", "%20"), r"\*", "%2A")


def node_key(cols: list[Column], mode: str = "digest") -> Column:
    """``digest``: 128 bits of the bound mask and length-prefixed values. ``text``: percent-encoded values joined by '/', '-' for an unbound one."""
    if not cols:
        return F.lit("k")
    if mode == "text":
        return F.concat_ws("/", *[F.coalesce(_uri(c), F.lit("-")) for c in cols])
    parts = [F.coalesce(c.cast("string"), F.lit("")) for c in cols]
    return F.md5(F.concat_ws("\x1f", bound_mask(cols), *[F.concat(F.length(p).cast("string"), F.lit(":"), p) for p in parts]))
