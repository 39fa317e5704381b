"""Noise as built-in column expressions.

Every draw is a function of a key string, so a repeated task or a reused plan gives
the same value and no second noisy copy leaks. A real release takes secret keys; tests
and oracles pin them. The uniform draw is the first 12 hexadecimal digits of the
key's MD5, centred in (0, 1).
"""

from __future__ import annotations

import hashlib
import math
import secrets

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


class Secret(str):
    """A key of the noise that nobody knows who sees the release; its draws go through SHA-256. Integers as seeds pin the noise, for tests and oracles only."""

    def __repr__(self) -> str:
        return "Secret(...)"


def fresh() -> Secret:
    return Secret(secrets.token_hex(32))


def uniform(key: Column) -> Column:
    return (F.conv(F.substring(F.md5(key), 1, 12), 16, 10).cast("bigint") + F.lit(0.5)) / F.lit(float(1 << 48))


def laplace(key: Column, scale: Column | float) -> Column:
    c = uniform(key) - 0.5
    return -(F.lit(scale) if isinstance(scale, (int, float)) else scale) * F.signum(c) * F.log(1 - 2 * F.abs(c))


def gumbel(key: Column) -> Column:
    return -F.log(-F.log(uniform(key)))


def geometric(key: Column, scale: Column | float) -> Column:
    """Two-sided geometric noise, for integer counts: the difference of two geometric draws."""
    b = F.lit(float(scale)) if isinstance(scale, (int, float)) else scale
    one = lambda tag: F.floor(F.log(uniform(F.concat(key, F.lit(tag)))) / (-1 / b))
    return (one("|+") - one("|-")).cast("double")


def log_tail(x: Column, scale: float) -> Column:
    """ln of the chance that Laplace noise of this scale is at least x, stable at both ends."""
    b = F.lit(float(scale))
    return F.when(x >= 0, F.lit(math.log(0.5)) - x / b).otherwise(F.log1p(-0.5 * F.exp(F.least(x, F.lit(0.0)) / b)))


def key_of(seed: int | Secret, tag: str, *parts: Column) -> Column:
    key = F.concat_ws("|", F.lit(str(seed)), F.lit(tag), *parts)
    return F.sha2(key, 256) if isinstance(seed, Secret) else key


def key_at(seed: int | Secret, tag: str, *parts: str) -> str:
    """The driver's copy of key_of()."""
    key = "|".join((str(seed), tag, *parts))
    return hashlib.sha256(key.encode()).hexdigest() if isinstance(seed, Secret) else key


def uniform_at(key: str) -> float:
    """The driver's copy of uniform()."""
    return (int(hashlib.md5(key.encode()).hexdigest()[:12], 16) + 0.5) / (1 << 48)


def laplace_at(key: str, scale: float) -> float:
    c = uniform_at(key) - 0.5
    return -scale * math.copysign(1, c) * math.log(1 - 2 * abs(c))


def gumbel_at(key: str) -> float:
    return -math.log(-math.log(uniform_at(key)))


def log_tail_at(x: float, scale: float) -> float:
    return math.log(0.5) - x / scale if x >= 0 else math.log1p(-0.5 * math.exp(x / scale))


def register(spark: SparkSession) -> None:
    """dp_uniform, dp_laplace, dp_gumbel for SQL text, as temporary SQL functions."""
    u = "((cast(conv(substring(md5(k), 1, 12), 16, 10) as bigint) + 0.5D) / 281474976710656D)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION dp_uniform(k STRING) RETURNS DOUBLE RETURN {u}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION dp_laplace(k STRING, b DOUBLE) RETURNS DOUBLE RETURN -b * signum({u} - 0.5D) * ln(1 - 2 * abs({u} - 0.5D))")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION dp_gumbel(k STRING) RETURNS DOUBLE RETURN -ln(-ln({u}))")
