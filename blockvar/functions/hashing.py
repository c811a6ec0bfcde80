"""Hashes as Spark column, SQL text and Python integer: a 4-wise independent one that places rows, and a keyed digest that draws."""

from __future__ import annotations

import hashlib
import random
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Two Mersenne primes. Products of residues of the first fit a BIGINT, those of the second need DECIMAL(38, 0).
PRIME, WIDE_PRIME = 2**31 - 1, 2**61 - 1


@dataclass(frozen=True)
class FourWiseHash:
    """A random cubic polynomial over a prime field, reduced to ``slots`` values.

    The slots are uniform up to slots / prime, so ``slots`` should be far below the prime. Keys are reduced modulo the
    prime first, negative ones too: different keys stay different if their range is below the prime.
    """

    coefficients: tuple[int, int, int, int]
    slots: int
    prime: int = PRIME

    @staticmethod
    def seeded(seed: int, slots: int, prime: int = PRIME) -> FourWiseHash:
        rng = random.Random(seed)
        return FourWiseHash(tuple(rng.randrange(prime) for _ in range(4)), slots, prime)

    def py(self, key: int) -> int:
        key, value = key % self.prime, 0
        for c in reversed(self.coefficients):
            value = (value * key + c) % self.prime
        return value % self.slots

    def expr(self, key: Column) -> Column:
        kind = "bigint" if self.prime <= PRIME else "decimal(38,0)"
        prime = F.lit(self.prime).cast(kind)
        key = F.pmod(key.cast(kind), prime).cast(kind)
        value = F.lit(self.coefficients[3]).cast(kind)
        for c in reversed(self.coefficients[:3]):
            value = ((value * key + F.lit(c).cast(kind)) % prime).cast(kind)
        return (value % F.lit(self.slots).cast(kind)).cast("bigint")

    def sql(self, key: str, slots: str | None = None) -> str:
        """The same in SQL; ``slots`` may be an expression."""
        p, kind = self.prime, "BIGINT" if self.prime <= PRIME else "HUGEINT"
        value = f"CAST({self.coefficients[3]} AS {kind})"
        for c in reversed(self.coefficients[:3]):
            value = f"(({value} * ((CAST({key} AS {kind}) % {p} + {p}) % {p}) + {c}) % {p})"
        return f"({value} % {slots or self.slots})"


#: Hexadecimal digits of a digest that are used: 60 bits.
DIGITS = 15


def keyed_py(kind: str, *parts: int) -> int:
    """60 bits that depend on a kind of draw and its numbers; draws of different numbers behave as independent."""
    return int(hashlib.md5(":".join(map(str, (kind, *parts))).encode()).hexdigest()[:DIGITS], 16)


def keyed_spark(kind: str, *parts: str) -> str:
    """The same as Spark SQL text over columns."""
    return f"CAST(conv(substring(md5(concat_ws(':', '{kind}', {', '.join(parts)})), 1, {DIGITS}), 16, 10) AS BIGINT)"


def keyed_duck(kind: str, *parts: str) -> str:
    """The same as DuckDB text."""
    return f"CAST('0x' || substr(md5(concat_ws(':', '{kind}', {', '.join(parts)})), 1, {DIGITS}) AS BIGINT)"
