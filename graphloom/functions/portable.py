"""Expressions that give the same values in any SQL engine: id hashes, integer features and weights."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def mix(c: Column, seed: int = 0) -> Column:
    """A hash of an id in 0 .. 2 ** 20 - 1 without 64-bit overflow."""
    whole = F.lit(1 << 32)
    x = F.pmod(F.pmod(c + F.lit(seed * 7919), F.lit(1 << 31)) * F.lit(1597334677), whole)
    x = F.pmod(x.bitwiseXOR(F.shiftright(x, 16)) * F.lit(1103515245), whole)
    x = F.pmod(x.bitwiseXOR(F.shiftright(x, 15)) * F.lit(1640531527), whole)
    return F.shiftright(x, 12)


def mix_sql(c: str, seed: int = 0) -> str:
    """The same hash as text for the oracle engine, whose integers are wider."""
    x0 = f"(((({c}) + {seed * 7919}) % 2147483648) * 1597334677 % 4294967296)"
    x1 = f"xor({x0}, {x0} >> 16)"
    x2 = f"(({x1}) * 1103515245 % 4294967296)"
    x3 = f"xor({x2}, {x2} >> 15)"
    return f"(({x3}) * 1640531527 % 4294967296 >> 12)"


def feature(c: Column, i: int) -> Column:
    """Integer feature i of a node id."""
    return F.pmod(c * F.lit(2 * i + 3) + F.lit(7 * i), F.lit(17)) - F.lit(8)


def feature_sql(c: str, i: int) -> str:
    return f"((({c}) * {2 * i + 3} + {7 * i}) % 17 - 8)"


def weight(layer: int, i: int, j: int) -> int:
    """Integer weight of input i for output j."""
    return (7 * i + 13 * j + 5 * layer) % 11 - 5
