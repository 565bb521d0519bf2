"""Canonical text of values, and the numeric view of text."""

from __future__ import annotations

import re
from decimal import ROUND_HALF_UP, Context, Decimal, InvalidOperation

from pyspark.sql import Column
from pyspark.sql import functions as F

NUMERIC = "decimal(38,6)"


def numeric_value(text: Column) -> Column:
    """Number in a text: one leading $ and one trailing % are dropped; null where it is no number."""
    trimmed = F.trim(text)
    return F.coalesce(trimmed.try_cast(NUMERIC), F.regexp_replace(trimmed, r"^\$|%$", "").try_cast(NUMERIC))


def money(x: Column) -> Column:
    return x.cast("decimal(18,2)").cast("string")


def stamp(ts: Column) -> Column:
    return ts.cast("string")


def plain(x: Column) -> Column:
    return x.cast("string")


#: Numbers are below this, as decimal(38,6) has 32 digits before the point.
LIMIT = Decimal(10) ** 32


def python_number(text: str | None) -> Decimal | None:
    """numeric_value() in Python: half away from zero at six places, none beyond decimal(38,6)."""
    if text is None or "_" in text:
        return None
    bare = re.sub(r"^\$|%(?=(?:\r\n|[\n\r\u0085\u2028\u2029])?\Z)", "", text.strip(" "))
    try:
        value = Decimal(bare)
    except InvalidOperation:
        return None
    if not value.is_finite() or value.copy_abs() >= LIMIT:
        return None
    value = value.quantize(Decimal("0.000001"), ROUND_HALF_UP, Context(prec=60))
    return value if value.copy_abs() < LIMIT else None
