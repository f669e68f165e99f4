"""Noise as a pure function of (seed, stage, key).

A retried task, a recomputed lineage or another partitioning draws the same noise again, so repeated reads
of a result cannot average it out, and every value can be checked in another SQL engine.

Two releases must not share noise, or their difference has none. ``secure``, the default, takes its seed from
the operating system and a new one for each run of a miner (:meth:`NoiseSource.for_release`). ``keyed`` is for
tests and benchmarks: its seed is known, and runs differ only where their release names do. ``none`` adds
nothing.

The 52-bit uniforms end the tail at about 36.7 / rate, a mass of 2^-52.
"""

from __future__ import annotations

import math
import secrets as os_secrets
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F


def uniform(*key: Column | str) -> Column:
    """A number strictly between 0 and 1 from the SHA-256 of the key parts joined by '|'."""
    text = F.concat_ws("|", *[F.lit(k) if isinstance(k, str) else k.cast("string") for k in key])
    return (F.conv(F.substring(F.sha2(text, 256), 1, 13), 16, 10).cast("long") + F.lit(0.5)) / F.lit(float(1 << 52))


def uniform_sql(*key: str) -> str:
    """The same for DuckDB; ``key`` are SQL expressions."""
    text = "concat_ws('|', " + ", ".join(f"cast({k} as varchar)" for k in key) + ")"
    return f"((('0x' || substr(sha256({text}), 1, 13))::bigint + 0.5) / 4503599627370496.0)"


@dataclass(frozen=True)
class NoiseSource:
    kind: str = "secure"
    seed: str = field(default_factory=lambda: os_secrets.token_hex(32))

    @classmethod
    def secure(cls) -> NoiseSource:
        return cls()

    def for_release(self, name: str = "") -> NoiseSource:
        """The source of one release. Without a name, keyed noise stays as it is and secure noise is new."""
        if self.kind == "none" or self.kind == "keyed" and not name:
            return self
        import hashlib

        fresh = os_secrets.token_hex(32) if self.kind == "secure" else ""
        return NoiseSource(self.kind, hashlib.sha256("|".join((self.seed, "release", name, fresh)).encode()).hexdigest())

    def geometric(self, rate: float, stage: str, key: Column) -> Column:
        """Two-sided geometric noise: P(z) proportional to exp(-rate * |z|), as the difference of two one-sided draws."""
        if self.kind == "none":
            return F.lit(0).cast("long")
        one = lambda side: F.floor(-F.log(uniform(self.seed, stage, key, side)) / F.lit(float(rate)))
        return (one("a") - one("b")).cast("long")

    def laplace(self, rate: float, stage: str, key: Column) -> Column:
        """The continuous counterpart."""
        if self.kind == "none":
            return F.lit(0.0)
        u = uniform(self.seed, stage, key, "l") - 0.5
        return -F.signum(u) * F.log1p(-2 * F.abs(u)) / F.lit(float(rate))

    def gumbel(self, stage: str, key: Column) -> Column:
        """Added to scores: the order of the sums draws by the exponential mechanism without replacement."""
        if self.kind == "none":
            return F.lit(0.0)
        return -F.log(-F.log(uniform(self.seed, stage, key, "g")))

    def draw(self, rate: float, stage: str, key: object) -> int:
        """One geometric draw on the driver, equal to the column's."""
        if self.kind == "none":
            return 0
        return math.floor(-math.log(self.unit(stage, key, "a")) / rate) - math.floor(-math.log(self.unit(stage, key, "b")) / rate)

    def unit(self, stage: str, key: object, side: str) -> float:
        import hashlib

        text = "|".join((self.seed, stage, str(key), side))
        return (int(hashlib.sha256(text.encode()).hexdigest()[:13], 16) + 0.5) / float(1 << 52)


def geometric_sql(seed: str, rate: str, stage: str, key: str) -> str:
    one = lambda side: f"floor(-ln({uniform_sql(repr(seed), repr(stage), key, repr(side))}) / ({rate}))"
    return f"cast({one('a')} - {one('b')} as bigint)"


def gumbel_sql(seed: str, stage: str, key: str) -> str:
    return f"(-ln(-ln({uniform_sql(repr(seed), repr(stage), key, repr('g'))})))"
