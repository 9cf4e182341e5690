"""Position and sign hashes as expressions that Spark evaluates without leaving generated code.

Portable hashes are 32-bit words of md5 and the same in any SQL engine; native ones are xxhash64.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from sketchpress.spec import SketchSpec

_PRIME = (1 << 31) - 1


def word(key: Column, j: int) -> Column:
    """The j-th 32-bit word of the key's md5."""
    return F.conv(F.substring(F.md5(key), 8 * j + 1, 8), 16, 10).cast("long")


def _salted(key: Column, seed: int, block: int) -> Column:
    prefix = (f"{seed}\x1e" if seed else "") + (f"{block}\x1f" if block else "")
    return F.concat(F.lit(prefix), key) if prefix else key


def words(key: str | Column, spec: SketchSpec) -> list[Column]:
    """The d 32-bit words that portable positions are made of, whatever the width."""
    key = F.col(key) if isinstance(key, str) else key
    return [word(_salted(key, spec.seed, i // 4), i % 4) for i in range(spec.d)]


def positions(key: str | Column, spec: SketchSpec) -> list[Column]:
    """The d counter positions of a key."""
    key = F.col(key) if isinstance(key, str) else key
    width = spec.width // spec.d if spec.layout == "rows" else spec.width
    out = []
    for i in range(spec.d):
        if spec.hash == "native":
            at = F.pmod(F.xxhash64(key, F.lit(spec.seed), F.lit(i)), F.lit(width))
        else:
            at = word(_salted(key, spec.seed, i // 4), i % 4) % width
        out.append((at + (i * width if spec.layout == "rows" else 0)).cast("int"))
    return out


def signs(key: str | Column, spec: SketchSpec) -> list[Column]:
    """The d signs of a key, 1 or -1."""
    key = F.col(key) if isinstance(key, str) else key
    if spec.hash == "native":
        return [F.when(F.pmod(F.xxhash64(F.lit("s"), key, F.lit(spec.seed), F.lit(i)), F.lit(2)) == 1, 1).otherwise(-1) for i in range(spec.d)]
    digits = F.md5(F.concat(F.lit("s\x1f"), _salted(key, spec.seed, 0)))
    return [F.when(F.substring(digits, i + 1, 1) >= "8", 1).otherwise(-1) for i in range(spec.d)]


def integer_position(key: str, width: int, a: int = 48271, b: int = 11) -> Column:
    """The position of an integer key by a modular hash, without md5."""
    return ((F.pmod(F.col(key), F.lit(_PRIME)) * a + b) % _PRIME % width).cast("int")


def start_indicator(position: Column, mu: int, seed: int = 0) -> Column:
    """A pseudo-random indicator of mu bits for a counter; the same on every evaluation."""
    mixed = (position.cast("long") * 40503 + seed * 30011 + 12820163) % _PRIME * 48271 % _PRIME
    return F.shiftright(mixed, 8).bitwiseAND(F.lit((1 << mu) - 1).cast("long")).cast("int")
