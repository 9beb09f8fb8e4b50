"""Column expressions shared by the operators."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Offset that keeps short decimals away from rounding ties, so engines agree on quantised values.
QUANT_OFFSET = 0.314159265


def quantise(x: Column, scale: float = 1e6) -> Column:
    return F.floor(x * F.lit(float(scale)) + F.lit(QUANT_OFFSET)).cast("long")


def hash32(text: Column) -> Column:
    """First 32 bits of the md5 of a string: the same number in every engine."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def unit(text: Column) -> Column:
    """Number in (0, 1) from the md5 of a string."""
    return (hash32(text).cast("double") + F.lit(0.5)) / F.lit(4294967296.0)


def hash_peer(doc: Column, peers: int, salt: str = "peer") -> Column:
    """Peer of a document by hash."""
    return F.pmod(hash32(F.concat(F.lit(salt), doc.cast("string"))), F.lit(peers)).cast("int")


def relative_change(new: Column, old: Column) -> Column:
    return F.abs(new - old) / F.greatest(F.abs(new), F.lit(1e-12))


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))
