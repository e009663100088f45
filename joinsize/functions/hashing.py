"""Hash and sign families over join keys, as Column arithmetic.

The two arithmetic families work modulo the prime 2^31 - 1, so that every product fits a long and any SQL engine gets
the same buckets. The cubic one is 4-wise independent and the default; the affine one is pairwise independent and
heavy-tailed on dense keys. SeededHash is the 64-bit choice for real data. All are deterministic functions of the value,
which is what makes samples of several tables agree and replays of a stream harmless.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PRIME = 2147483647


def residue(value: Column) -> Column:
    return F.pmod(value.cast("long"), F.lit(PRIME).cast("long"))


@dataclass(frozen=True)
class AffineHash:
    a: int
    b: int
    space: int = PRIME

    def bucket(self, value: Column) -> Column:
        return (F.lit(self.a).cast("long") * residue(value) + self.b) % PRIME


@dataclass(frozen=True)
class PolyHash:
    """Cubic polynomial, highest coefficient first; coefficients are numbers or columns of a trial table."""

    a3: int | Column
    a2: int | Column
    a1: int | Column
    a0: int | Column
    space: int = PRIME

    def bucket(self, value: Column) -> Column:
        v, h = residue(value), self._term(self.a3)
        for a in (self.a2, self.a1, self.a0):
            h = (h * v + self._term(a)) % PRIME
        return h

    @staticmethod
    def _term(a: int | Column) -> Column:
        return a if isinstance(a, Column) else F.lit(a).cast("long")


@dataclass(frozen=True)
class SeededHash:
    """A number seeded by the value: 53 bits of a 64-bit hash, for any type and any number of columns.

    kind: the type that values are brought to first, so that equal values of several types share a bucket."""

    seed: int
    space: int = 1 << 53
    kind: str | None = None

    def bucket(self, *values: Column) -> Column:
        same = [v.cast(self.kind) for v in values] if self.kind else values
        return F.shiftrightunsigned(F.xxhash64(F.lit(self.seed), *same), 11)


@dataclass(frozen=True)
class FoldedHash:
    """An arithmetic hash over the folded form of a key of any type. Rows are joined by the key itself: keys that share a
    bucket are in or out together, and nothing else."""

    hash: PolyHash
    space: int = PRIME

    def bucket(self, value: Column) -> Column:
        return self.hash.bucket(fold_key(value))


Hash = AffineHash | PolyHash | SeededHash | FoldedHash

INTEGRAL = ("tinyint", "smallint", "int", "bigint")


class HashDomainError(ValueError):
    """A hash was asked for that doesn't tell all values of a type apart."""


def choose_hash(kind: str, seed: int, family: str, name: str = "seeded") -> Hash:
    """The hash of a family for keys of a type (as in df.dtypes).

    seeded: for all types; whole numbers of any width share buckets, all else is hashed as text. poly: the arithmetic
    family, for whole numbers of at most 32 bits; wider ones would meet again modulo its prime, so it refuses them."""
    if name == "poly":
        if kind not in INTEGRAL[:3]:
            raise HashDomainError(f"keys of type {kind} don't fit the arithmetic hash: use seeded")
        return draw_hash(seed, family)
    if name != "seeded":
        raise HashDomainError(f"there is no hash {name}")
    own = int(hashlib.md5(f"{seed}:{family}".encode()).hexdigest()[:15], 16)
    return SeededHash(own, kind="bigint" if kind in INTEGRAL else "string")


def threshold(p: float, space: int) -> int:
    """The bucket that a probability stands for; too small a probability for the space is refused."""
    if not 0 < p <= 1:
        raise ValueError(f"a sampling probability is above 0 and at most 1, not {p}")
    limit = int(p * space)
    if limit < 1:
        raise ValueError(f"{p} is too small for {space} buckets: use SeededHash")
    return limit


def included(h: Hash, value: Column, p: float) -> Column:
    """The inclusion test: bucket below p of the space, an integer comparison."""
    return F.lit(True) if p >= 1 else h.bucket(value) < F.lit(threshold(p, h.space)).cast("long")


@dataclass(frozen=True)
class SignFamily:
    """+1 or -1 for each value by the parity of a bucket: 4-wise independent over a PolyHash, 2-wise over an AffineHash."""

    hash: Hash

    def sign(self, value: Column) -> Column:
        return F.lit(1).cast("long") - 2 * (self.hash.bucket(value) % 2)


@dataclass(frozen=True)
class RangeSummableSigns:
    """Signs by parity of the bits that a value shares with a mask: 3-wise independent, and a range has a closed sum.

    Below the lowest bit of the mask signs don't change, and at that bit they flip, so blocks cancel in pairs."""

    mask: int
    flip: int

    def sign(self, value: Column) -> Column:
        parity = (F.bit_count(value.cast("long").bitwiseAND(F.lit(self.mask).cast("long"))) + self.flip) % 2
        return (1 - 2 * parity).cast("long")

    def below(self, x: int) -> int:
        """Sum of the signs of 0 .. x - 1."""
        first = -1 if self.flip else 1
        if self.mask == 0:
            return first * x
        block = self.mask & -self.mask
        rest = x % (2 * block)
        base = x - rest
        sign = first * (-1) ** ((base & self.mask).bit_count() % 2)
        return sign * (rest if rest <= block else 2 * block - rest)

    def range_sum(self, lo: int, hi: int) -> int:
        """Sum of the signs of lo .. hi, both included, in constant time."""
        return self.below(hi + 1) - self.below(lo)

    def range_sums(self, lo: Column, hi: Column) -> Column:
        """The same for columns."""

        def below(x: Column) -> Column:
            first = -1 if self.flip else 1
            if self.mask == 0:
                return first * x
            block = self.mask & -self.mask
            rest = F.pmod(x, F.lit(2 * block))
            parity = F.bit_count((x - rest).bitwiseAND(F.lit(self.mask).cast("long"))) % 2
            return first * (1 - 2 * parity) * F.when(rest <= block, rest).otherwise(2 * block - rest)

        return (below(hi.cast("long") + 1) - below(lo.cast("long"))).cast("long")


def fold_key(*cols: Column, mode: str = "parity") -> Column:
    """A long for keys of any type: 28 bits that other engines can compute, too, or the native 64-bit hash."""
    if mode == "native":
        return F.xxhash64(*cols)
    text = cols[0].cast("string") if len(cols) == 1 else F.concat_ws("\x1f", *[c.cast("string") for c in cols])
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 7), 16, 10).cast("long")


def coefficient(seed: int, family: str, trial: int, place: int) -> int:
    """A coefficient of a drawn hash: 32 bits of a digest, modulo the prime."""
    return int(hashlib.md5(f"{seed}:{family}:{trial}:{place}".encode()).hexdigest()[:8], 16) % PRIME


def coefficient_column(seed: int, family: str, trial: Column, place: int) -> Column:
    name = F.concat(F.lit(f"{seed}:{family}:"), trial.cast("string"), F.lit(f":{place}"))
    return F.conv(F.substring(F.md5(name.cast("binary")), 1, 8), 16, 10).cast("long") % PRIME


def draw_hash(seed: int, family: str, trial: int = 0) -> PolyHash:
    """The hash of a class (or any other family name) under a seed; each family is independent of the others."""
    return PolyHash(*[coefficient(seed, family, trial, i) for i in range(4)])


def draw_hashes(seed: int, families, trial: int = 0) -> dict[str, PolyHash]:
    return {f: draw_hash(seed, f, trial) for f in families}


def drawn(spark: SparkSession, n: int, seed: int, families, name: str = "trial") -> DataFrame:
    """One row for each of n redraws with the coefficients of every family; small and made for a broadcast."""
    rows = spark.range(n).select(F.col("id").alias(name))
    return rows.select(name, *[coefficient_column(seed, f, F.col(name), i).alias(f"{f}_{i}") for f in families for i in range(4)])


def drawn_hash(family: str) -> PolyHash:
    """The hash whose coefficients are the columns that `drawn` made."""
    return PolyHash(*[F.col(f"{family}_{i}") for i in range(4)])
