"""Level hashes as built-in column expressions, and the same in DuckDB's SQL.

A hash maps a target to a bucket of ``bits`` bits; the level of a bucket is the
number of its leading zeros, so a level of at least L is a bucket under
2^(bits - L): a plain range test that scans and filters understand.
"""

from __future__ import annotations

import random
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, functions as F, types as T


def text_of(df: DataFrame, name: str) -> Column:
    """A column as text with one spelling for equal values: -0.0 is 0.0, times are microseconds."""
    kind = df.schema[name].dataType
    c = F.col(name)
    if isinstance(kind, T.MapType):
        raise TypeError(f"{name}: a map is no target")
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        return F.when(c == 0, F.lit("0.0")).otherwise(c.cast("double").cast("string"))
    return c.cast("string")


def canonical(df: DataFrame, names: list[str]) -> Column:
    """One text for a combination; lengths in front keep ('a|b','c') and ('a','b|c') apart. Null if a part is null."""
    if len(names) == 1:
        return text_of(df, names[0])
    parts = []
    for n in names:
        t = text_of(df, n)
        parts += [F.length(t).cast("string"), F.lit(":"), t]
    return F.concat(*parts)


def duck_canonical(names: list[str]) -> str:
    if len(names) == 1:
        return f"CAST({names[0]} AS VARCHAR)"
    return " || ".join(f"length(CAST({n} AS VARCHAR)) || ':' || CAST({n} AS VARCHAR)" for n in names)


@dataclass(frozen=True)
class LevelHash:
    """kind: linear, md5_60 or xx64."""

    kind: str
    seed: int
    bits: int
    alpha: int = 0
    beta: int = 0

    @staticmethod
    def linear(bits: int, seed: int) -> "LevelHash":
        """(alpha * code + beta) mod 2^bits over codes from 0 on. Levels are right one by one; pairs are not
        independent: neighbours at a quarter or half of the domain go together more often than they should, and
        codes of 2^bits and above always go with the code that they are equal to mod 2^bits: estimates stay
        unbiased over seeds, but spread more. Negative codes are refused."""
        if not 1 <= bits <= 31:
            raise ValueError("a linear hash has 1 to 31 bits; use md5_60 beyond")
        r = random.Random(seed)
        return LevelHash("linear", seed, bits, r.randint(1, 2**bits - 1), r.randint(0, 2**bits - 1))

    @staticmethod
    def md5_60(seed: int) -> "LevelHash":
        return LevelHash("md5_60", seed, 60)

    @staticmethod
    def xx64(seed: int) -> "LevelHash":
        return LevelHash("xx64", seed, 60)

    @staticmethod
    def of(kind: str, seed: int, bits: int = 31) -> "LevelHash":
        return LevelHash.linear(bits, seed) if kind == "linear" else LevelHash(kind, seed, 60)

    def bucket(self, df: DataFrame, target: list[str]) -> Column:
        if self.kind == "linear":
            if len(target) != 1 or not isinstance(df.schema[target[0]].dataType, T.IntegralType):
                raise TypeError("a linear hash takes one integer target")
            code = F.col(target[0]).cast("long")
            checked = F.when(code < 0, F.raise_error(F.lit("target outside the linear hash's domain")).cast("long")).otherwise(code)
            return (checked.bitwiseAND(F.lit(2**self.bits - 1)) * self.alpha + self.beta).bitwiseAND(F.lit(2**self.bits - 1))
        text = canonical(df, target)
        if self.kind == "md5_60":
            return F.conv(F.substring(F.md5(F.concat(F.lit(f"{self.seed}|"), text)), 1, 15), 16, 10).cast("long")
        return F.shiftrightunsigned(F.xxhash64(F.lit(self.seed), text), 4)

    def duck_bucket(self, target: list[str]) -> str:
        if self.kind == "linear":
            return f"(({target[0]} * {self.alpha} + {self.beta}) & {2**self.bits - 1})"
        if self.kind == "md5_60":
            return f"CAST('0x' || substr(md5('{self.seed}|' || {duck_canonical(target)}), 1, 15) AS BIGINT)"
        raise ValueError("xx64 has no twin in DuckDB")

    def level(self, bucket: Column) -> Column:
        return (F.lit(self.bits) - F.when(bucket == 0, F.lit(0)).otherwise(F.length(F.bin(bucket)))).cast("int")

    def duck_level(self, bucket: str) -> str:
        return f"({self.bits} - CASE WHEN {bucket} = 0 THEN 0 ELSE length(bin({bucket})) END)"

    def admits(self, bucket: Column, level: int) -> Column:
        """True for buckets of this level or above."""
        return bucket < F.lit(1 << (self.bits - level))


def priority(df: DataFrame, row_key: list[str], seed: int) -> Column:
    """A row's place in line, from its key alone, so that a task that runs again decides alike."""
    return F.md5(F.concat(F.lit(f"row{seed}|"), canonical(df, row_key)))


def duck_priority(row_key: list[str], seed: int) -> str:
    return f"md5('row{seed}|' || {duck_canonical(row_key)})"
