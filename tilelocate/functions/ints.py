"""Engine-independent integers: everything random or rounded is derived from md5 digests and whole numbers, so results
do not depend on partitioning and can be compared with other engines."""

from __future__ import annotations

import hashlib
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

SCALE = 10_000


def md5_int(text: Column, first: int = 1, digits: int = 8) -> Column:
    """Hex digits first .. first+digits-1 of the md5 of a string as a non-negative long."""
    return F.conv(F.substring(F.md5(text.cast("binary")), first, digits), 16, 10).cast("long")


def md5_normal(text: Column) -> Column:
    """Sum of the first four bytes of the md5 less 510: an integer close to normal, mean 0, deviation 147.8."""
    return reduce(lambda a, b: a + b, (md5_int(text, 1 + 2 * k, 2) for k in range(4))) - 510


def py_normal(text: str) -> int:
    return sum(hashlib.md5(text.encode()).digest()[:4]) - 510


def py_int(text: str, digits: int = 8) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:digits], 16)


def quantize(vector: Column) -> Column:
    """Array of floats as whole numbers of 1 / SCALE."""
    return F.transform(vector, lambda x: F.floor(x.cast("double") * SCALE + 0.5).cast("long"))


def total(parts) -> Column:
    return reduce(lambda a, b: a + b, parts)
