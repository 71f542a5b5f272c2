"""Draws that are functions of a seed and a key, so that any engine repeats them. A secret seed keeps them private."""

from __future__ import annotations

from pyspark.sql import Column, functions as F


def uniform(seed: str, *keys: Column) -> Column:
    """In (0, 1), from twelve digits of a digest."""
    text = F.concat_ws("|", F.lit(seed), *(k.cast("string") for k in keys))
    return (F.conv(F.substring(F.md5(text.cast("binary")), 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)


def gumbel(seed: str, *keys: Column) -> Column:
    return -F.ln(-F.ln(uniform(seed, *keys)))


def laplace(scale: Column, seed: str, *keys: Column) -> Column:
    u = uniform(seed, *keys)
    return -scale * F.signum(u - 0.5) * F.ln(1 - 2 * F.abs(u - 0.5))
