"""Per-level key hashing: each level above the leaves maps the keys of the level below into a smaller range."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def md5_number(text: Column) -> Column:
    """First 15 hex digits of the MD5 as a number: a hash that other engines can recompute."""
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("bigint")


@dataclass(frozen=True)
class LevelHash:
    """moduli[i - 1] is the key range of level i, strictly falling; None keeps raw keys at every level.

    family "xxhash64" rehashes with a seed per level; "md5" takes the leaf key's MD5 number and folds it further, which
    SQL engines without xxhash64 can follow.
    """

    moduli: tuple[int, ...] | None = (1 << 20, 1 << 16, 1 << 12)
    family: str = "xxhash64"

    def __post_init__(self):
        if self.moduli is not None and any(a <= b for a, b in zip(self.moduli, self.moduli[1:])):
            raise ValueError("moduli must fall strictly from level to level")
        if self.family not in ("xxhash64", "md5"):
            raise ValueError(f"unknown hash family {self.family}")

    def next_key(self, key: Column, level: int) -> Column:
        """Key at `level` from the key at the level below."""
        if level == 0 or self.moduli is None:
            return key
        m = self.moduli[min(level, len(self.moduli)) - 1]
        if self.family == "md5":
            number = md5_number(key) if level == 1 else key.cast("bigint")
        else:
            number = F.xxhash64(F.lit(level), key)
        return F.pmod(number, F.lit(m)).cast("string")

    def key_at(self, key: Column, level: int) -> Column:
        """Key at `level` from the canonical leaf key."""
        for i in range(1, level + 1):
            key = self.next_key(key, i)
        return key


# --- the same on the driver, for literals

_MASK = (1 << 64) - 1


def hash_text(key: str, level: int, moduli: list[int] | None, family: str) -> str:
    """The key at a level, as LevelHash computes it on columns."""
    import hashlib

    for i in range(1, level + 1):
        if moduli is None:
            return key
        m = moduli[min(i, len(moduli)) - 1]
        if family == "md5":
            number = int(hashlib.md5(key.encode()).hexdigest()[:15], 16) if i == 1 else int(key)
        else:
            number = xx64(key.encode(), xx64_int(i, 42))
            number -= 1 << 64 if number >> 63 else 0
        key = str(number % m)
    return key


def xx64(data: bytes, seed: int) -> int:
    import xxhash

    return xxhash.xxh64_intdigest(data, seed & _MASK)


def xx64_int(value: int, seed: int) -> int:
    """How Spark's xxhash64 takes a 32-bit integer."""
    p1, p2, p3, p5 = 0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5
    h = (seed + p5 + 4) & _MASK
    h ^= ((value & 0xFFFFFFFF) * p1) & _MASK
    h = ((((h << 23) | (h >> 41)) & _MASK) * p2 + p3) & _MASK
    h ^= h >> 33
    h = h * p2 & _MASK
    h ^= h >> 29
    h = h * p3 & _MASK
    return h ^ (h >> 32)


def signed_xx64(text: str) -> int:
    """xxhash64 of one text column, as Spark computes it."""
    number = xx64(text.encode(), 42)
    return number - (1 << 64) if number >> 63 else number
