"""Ids and pseudo-random numbers that any SQL engine computes alike; no engine's own hash is used."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed values of the modular generator.
FACTOR_A, FACTOR_B, MODULUS, REDUCE = 2654435761, 40503, 1000003, 1 << 30
PLACE_MODULUS, PLACE_DIVISOR = 1 << 32, 65536


def typed_id(key: Column, kind: int, kinds: int) -> Column:
    """key * kinds + kind: entities of several types in one id space."""
    return (key.cast("long") * kinds + kind).cast("long")


def text_id(text: Column) -> Column:
    """The first 60 bits of the text's MD5."""
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def uniform(a: Column, b: Column | int = 0) -> Column:
    """A number in [0, 1) that a and b alone determine."""
    b = F.lit(b).cast("long") if isinstance(b, int) else b
    return F.pmod(F.pmod(a, F.lit(REDUCE)) * FACTOR_A + F.pmod(b, F.lit(REDUCE)) * FACTOR_B, F.lit(MODULUS)) / F.lit(float(MODULUS))


def machine_of(key: Column, machines: int, seed: int = 0) -> Column:
    """The machine that a node is placed on."""
    spread = F.pmod(F.pmod(key + seed * 7919, F.lit(REDUCE)) * FACTOR_A, F.lit(PLACE_MODULUS))
    return F.pmod(F.floor(spread / PLACE_DIVISOR).cast("long"), F.lit(machines)).cast("long")
