"""Random numbers that are functions of a key: the same key gives the same number, on any retry.

The key holds the session's seed, the query, the number of the draw and what the number is for, so no
two draws and no two queries share randomness.  ``portable`` takes 52 bits of an MD5 and can be repeated
in any SQL engine; ``fast`` takes 52 bits of xxHash64.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 52


def u52(seed: int, *key: Column | str, purpose: Column | str = "", mode: str = "portable") -> Column:
    """A number in [0, 2**52)."""
    parts = [F.lit(str(seed)), purpose if isinstance(purpose, Column) else F.lit(purpose), *((F.col(c) if isinstance(c, str) else c) for c in key)]
    if mode == "fast":
        return F.xxhash64(*parts).bitwiseAND(F.lit((1 << BITS) - 1))
    text = F.concat_ws("|", *(p.cast("string") for p in parts))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("bigint")


def below(limit: Column, *args, **kw) -> Column:
    """A number in [0, limit); the bias is below limit / 2**52."""
    return F.pmod(u52(*args, **kw), limit)
