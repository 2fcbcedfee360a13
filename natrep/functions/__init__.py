"""Column helpers shared by the operators."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Built-in hashes by name; each takes a binary column.
HASHES = {
    "sha1": F.sha1,
    "md5": F.md5,
    "sha2_256": lambda c: F.sha2(c, 256),
    "xxhash64": lambda c: F.lpad(F.lower(F.hex(F.xxhash64(c))), 16, "0"),
    "crc32": lambda c: F.lpad(F.lower(F.hex(F.crc32(c))), 8, "0"),
}
BITS = {"sha1": 160, "md5": 128, "sha2_256": 256, "xxhash64": 64, "crc32": 32}


def pair_hash(fp: Column, rank: Column) -> Column:
    """Stateless priority of a rank for a fingerprint."""
    return F.sha1(F.concat(fp, F.lit(":"), rank.cast("string")))


def hex_number(digest: Column, digits: int = 8) -> Column:
    return F.conv(F.substring(digest, 1, digits), 16, 10).cast("bigint")


def joined(array: Column) -> Column:
    return F.array_join(F.transform(array, lambda x: x.cast("string")), ",")


def ratio(a: Column, b: Column) -> Column:
    return F.round(a.cast("double") / b.cast("double"), 6)
