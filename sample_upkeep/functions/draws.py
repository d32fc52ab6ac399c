"""Keyed random draws (D1-D5): a draw is a function of seed, purpose and counters.

Nothing is stored or restored: a retried task, another partitioning or a second pass over the same
keys gives the same numbers. ``xxhash64`` is the fast algorithm; ``md5`` gives the same numbers in
other SQL engines.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def uniform(seed: int | Column, tag: str, *keys: Column | str, algo: str = "xxhash64") -> Column:
    """A number in [0, 1) for (seed, tag, keys)."""
    seed = F.lit(seed) if isinstance(seed, int) else seed
    columns = [F.col(k) if isinstance(k, str) else k for k in keys]
    if algo == "xxhash64":
        return F.shiftrightunsigned(F.xxhash64(seed.cast("long"), F.lit(tag), *[c.cast("long") for c in columns]), 11) / F.lit(float(1 << 53))
    if algo == "md5":
        digest = F.md5(F.concat_ws(":", *[c.cast("string") for c in (seed, F.lit(tag), *columns)]))
        return F.conv(F.substring(digest, 1, 13), 16, 10).cast("bigint") / F.lit(float(1 << 52))
    raise ValueError(f"unknown draw algorithm {algo!r}")


def may_be_below(most: int | Column, pos: Column, seed: int | Column, tag: str, *keys: Column | str, algo: str = "xxhash64") -> Column:
    """True wherever ``uniform`` of the same keys is below ``most`` / pos, and elsewhere for few draws
    only: a cheap test to come first. Of md5 it looks at the leading zeros of the digest alone, one
    digit for each power of 16, and makes no number."""
    if algo != "md5":
        return uniform(seed, tag, *keys, algo=algo) < most / pos
    seed = F.lit(seed) if isinstance(seed, int) else seed
    columns = [F.col(k) if isinstance(k, str) else k for k in keys]
    digest = F.md5(F.concat_ws(":", *[c.cast("string") for c in (seed, F.lit(tag), *columns)]))
    zeros = F.when(pos >= most * 16**4, F.lit("0000")).when(pos >= most * 16**3, F.lit("000")).when(pos >= most * 16**2, F.lit("00")).when(pos >= most * 16, F.lit("0")).otherwise(F.lit(""))
    return digest.startswith(zeros)


def accepts(pos: Column, size: Column, seed, algo: str = "xxhash64", generation: int = 0) -> Column:
    """The reservoir test: row number ``pos`` becomes a candidate with probability size / pos.

    Deletions give positions out a second time, so after each of them a new ``generation`` of
    draws begins: the draw that decided over one row never decides over another.
    """
    keys = (F.lit(generation), pos) if generation else (pos,)
    return uniform(seed, "acc", *keys, algo=algo) < size / pos


def accepts_biased(pos: Column, rate: float, seed, algo: str = "xxhash64") -> Column:
    """The test with a constant probability: later rows are favoured, the sample is not uniform."""
    return uniform(seed, "bias", pos, algo=algo) < F.lit(rate)


def slot_of(g: Column, size: Column, seed, algo: str = "xxhash64") -> Column:
    """The slot that candidate number ``g`` of the sample's whole life is thrown at."""
    return (F.floor(uniform(seed, "slot", g, algo=algo) * size) + 1).cast("long")


def gap(k: Column, size: Column, seed, epoch: Column, algo: str = "xxhash64") -> Column:
    """How many candidates lose between survivors k-1 and k, counted from the newest: geometric
    with losing probability k / size. gap(0) is 0 and draws nothing; k = size never occurs."""
    lost = k.cast("double") / size.cast("double")
    # ln(k / size) as log1p of the free share keeps its digits when size is large
    drawn = F.floor(F.log(1 - uniform(seed, "gap", epoch, k, algo=algo)) / (F.log(lost) if algo == "md5" else F.log1p(lost - 1)))
    return F.when(k > 0, drawn).otherwise(F.lit(0)).cast("long")
