"""Coin tosses that are functions of what they decide.

A toss is the first 52 bits of the md5 of its key, so it is the same in any engine, partition, retry
or replay.  Keys keep purposes apart: a hop's tosses never depend on the walk that takes the hop, and
a repair's tosses depend on the walk, the round and the draw.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

BITS = 52
FIELDS = ("phase", "walk", "node", "ordinal", "step")
PURPOSES = ("anchor", "hop", "draw", "step", "start", "reset", "jump", "final", "order")


def _text(x) -> Column:
    return x.cast("string") if isinstance(x, Column) else F.lit(str(x))


def coin(seed: int, purpose: str, **key) -> Column:
    """Whole number in [0, 2**52); key fields that are not given are -1."""
    parts = [_text(seed), _text(purpose), *[_text(key.get(f, -1)) for f in FIELDS]]
    return F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 13), 16, 10).cast("long")


def coin_py(seed: int, purpose: str, **key) -> int:
    text = "|".join(str(x) for x in (seed, purpose, *[key.get(f, -1) for f in FIELDS]))
    return int(hashlib.md5(text.encode()).hexdigest()[:13], 16)


def coin_sql(seed: int, purpose: str, **key) -> str:
    """The same number in DuckDB; key values are SQL expressions."""
    parts = ", ".join([f"'{seed}'", f"'{purpose}'", *[f"CAST({key.get(f, -1)} AS VARCHAR)" for f in FIELDS]])
    return f"CAST('0x' || substr(md5(concat_ws('|', {parts})), 1, 13) AS BIGINT)"


def uniform(c: Column) -> Column:
    """The toss in [0, 1)."""
    return c / F.lit(float(1 << BITS))


def threshold(p: float) -> int:
    return int(p * (1 << BITS))


def is_anchor(node: Column, alpha: float, seed: int) -> Column:
    """Whether a node is kept by independent sampling; a predicate, nothing is stored."""
    return coin(seed, "anchor", node=node) < F.lit(threshold(alpha))


def is_anchor_py(node: int, alpha: float, seed: int) -> bool:
    return coin_py(seed, "anchor", node=node) < threshold(alpha)


def fast_coin(seed: int, purpose: str, **key) -> Column:
    """Cheaper toss of 52 bits for work that no other engine has to repeat."""
    return F.shiftrightunsigned(F.xxhash64(_text(seed), _text(purpose), *[_text(key.get(f, -1)) for f in FIELDS]), 64 - BITS)


def register(spark: SparkSession) -> None:
    """SQL functions ``coin_of`` and ``is_anchor`` in the session."""
    fields = ", ".join(f"{f} BIGINT" for f in FIELDS)
    names = ", ".join(("seed", "purpose", *FIELDS))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION coin_of(seed INT, purpose STRING, {fields}) RETURNS BIGINT RETURN CAST(conv(substr(md5(concat_ws('|', {names})), 1, 13), 16, 10) AS BIGINT)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION is_anchor(node BIGINT, alpha DOUBLE, seed INT) RETURNS BOOLEAN RETURN coin_of(seed, 'anchor', -1L, -1L, node, -1L, -1L) < CAST(alpha * {1 << BITS} AS BIGINT)")
