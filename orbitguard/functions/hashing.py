"""Draws by md5, which every SQL engine has, and multiset hashes on built-in aggregates."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(x) -> Column:
    return x if isinstance(x, Column) else F.col(x)


def keyed(seed: str, *parts) -> Column:
    """md5 of the seed and the parts, joined by colons."""
    return F.md5(F.concat_ws(":", F.lit(seed), *[_col(p).cast("string") for p in parts]))


def uniform01(seed: str, *parts) -> Column:
    """A uniform in [0, 1) with 32 bits."""
    return F.conv(F.substring(keyed(seed, *parts), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def multiset_hash(*parts, salt: int = 0) -> Column:
    """An aggregate: a hash of the multiset of (distinct) rows of parts, whatever their order. Rows that repeat must be counted first."""
    return F.bit_xor(F.xxhash64(F.lit(salt), *[_col(p) for p in parts]))


def copies_needed(size, k) -> Column:
    """Instances of a cell, itself included, until it has at least k members."""
    return F.greatest(F.lit(1), F.ceil(_col(k) / _col(size))).cast("long") if not isinstance(k, int) else F.greatest(F.lit(1), F.ceil(F.lit(k) / _col(size))).cast("long")
