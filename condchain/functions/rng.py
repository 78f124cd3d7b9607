"""Reproducible random numbers: pure functions of a row's id, a seed and a name.

Nothing here depends on partitions, order or retries, unlike rand().
"""

from pyspark.sql import Column
from pyspark.sql import functions as F


def u01(ident, seed: int, name: str, mode: str = "portable") -> Column:
    """Uniform in [0, 1). ``portable``: 32 bits of an MD5, which other engines can repeat; ``fast``: 53 bits of xxhash64."""
    ident = F.col(ident) if isinstance(ident, str) else ident
    if mode == "fast":
        return F.shiftrightunsigned(F.xxhash64(ident, F.lit(seed), F.lit(name)), 11) * F.lit(2.0**-53)
    text = F.concat_ws(":", ident.cast("string"), F.lit(str(seed)), F.lit(name))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") / F.lit(4294967296.0)


def normal(ident, seed: int, name: str) -> Column:
    """Standard normal, from two uniforms."""
    u, v = u01(ident, seed, name + "/r"), u01(ident, seed, name + "/a")
    return F.sqrt(-2 * F.log(1 - u)) * F.cos(2 * F.pi() * v)


def row_id(*keys: str) -> Column:
    """An id made of a row's key columns."""
    return F.md5(F.concat_ws(":", *(F.col(k).cast("string") for k in keys)))
