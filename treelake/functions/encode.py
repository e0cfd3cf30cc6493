"""Order-preserving binary keys, built from Catalyst expressions alone.

A local key is a keyed flag, a type rank and its parts; every part is prefix-free, so
keys laid end to end compare like the lists of their components and an ancestor comes
before what lies below it. Nulls come first. Strings compare by their UTF-8 bytes.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

_SIGN = -(1 << 63)


def enc_int(c: Column) -> Column:
    """8 bytes, big-endian, sign flipped."""
    return F.unhex(F.lpad(F.hex(c.cast("long").bitwiseXOR(F.lit(_SIGN))), 16, "0"))


def enc_short(c: Column) -> Column:
    """4 bytes for ranks and positions that fit an unsigned 32-bit number."""
    return F.unhex(F.lpad(F.hex(c.cast("long")), 8, "0"))


def enc_str(c: Column) -> Column:
    """UTF-8, NUL escaped, closed by two zero bytes."""
    escaped = F.replace(c, F.lit("\x00"), F.lit("\x00\xff"))
    return F.concat(F.encode(escaped, "UTF-8"), F.unhex(F.lit("0000")))


def enc_time(c: Column) -> Column:
    return enc_int(F.unix_micros(c.cast("timestamp")))


def enc_date(c: Column) -> Column:
    return enc_int(F.unix_date(c.cast("date")))


def enc_decimal(c: Column, scale: int) -> Column:
    return enc_int((c.cast(f"decimal(38,{scale})") * F.lit(10**scale)).cast("long"))


def enc_bool(c: Column) -> Column:
    return enc_int(c.cast("int"))


def _double_bits(x):
    import numpy as np
    import pandas as pd

    raw = (x.to_numpy("float64") + 0.0).view("int64")
    return pd.Series(np.where(raw < 0, ~raw ^ np.int64(-(1 << 63)), raw))


def enc_double(c: Column) -> Column:
    """IEEE bits in order; no SQL function reads them, so one Arrow scalar function does."""
    import pandas as pd

    _double_bits.__annotations__ = {"x": pd.Series, "return": pd.Series}
    return enc_int(F.pandas_udf(_double_bits, "long")(c))


ENCODERS = {"int": enc_int, "long": enc_int, "string": enc_str, "timestamp": enc_time, "date": enc_date, "boolean": enc_bool, "double": enc_double}


def part(c: Column, kind: str) -> Column:
    """One component: a tag byte for null or present, then its bytes."""
    return F.when(c.isNull(), F.unhex(F.lit("00"))).otherwise(F.concat(F.unhex(F.lit("01")), ENCODERS[kind](c)))


def local_key(parts: list[tuple[Column, str]], type_rank: int = 0, tie: Column | None = None) -> Column:
    """Key of a keyed node; tie adds a position where parts may be equal."""
    pieces = [F.unhex(F.lit(f"00{type_rank:08X}"))] + [part(c, k) for c, k in parts]
    if tie is not None:
        pieces.append(enc_int(tie))
    return F.concat(*pieces)


def unkeyed_key(pos: Column) -> Column:
    """Key of an unkeyed node: behind all keyed siblings, in input order."""
    return F.concat(F.unhex(F.lit("01")), enc_int(pos))


def compare_abs(a: Column, b: Column) -> Column:
    """-1, 0 or 1 in the order of absolute keys."""
    return F.when(a < b, -1).when(a > b, 1).otherwise(0)


def is_ancestor(a: Column, b: Column) -> Column:
    """Whether the node of key a lies above that of key b."""
    return b.startswith(a) & (a != b)


def upper_bound(a: Column) -> Column:
    """Least key above all keys that begin with a: no component begins with byte FF."""
    return F.concat(a, F.unhex(F.lit("FF")))
