"""Digests of call sites that Spark and any SQL engine with md5 agree on."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Ten times a digest of so many bits still fits a signed 64-bit integer.
WIDTH = 59


def site_digest(text: Column, width: int = WIDTH) -> Column:
    """A digest of `width` bits: 59 from md5 (portable, safe to weight under ANSI arithmetic), or 64 from xxhash64."""
    if width == 64:
        return F.xxhash64(text)
    if not 1 <= width <= WIDTH:
        raise ValueError("width is 64 or at most 59")
    return F.conv(F.substring(F.md5(text.cast("string").cast("binary")), 1, 15), 16, 10).cast("bigint").bitwiseAND(F.lit((1 << width) - 1))


def weight(position: Column) -> Column:
    """The order weight of an event: its number modulo 10, plus 1. Numbers begin at 1."""
    return position % 10 + 1


def weighted(site: Column, position: Column, width: int = WIDTH) -> Column:
    """site * weight; 64-bit digests wrap around as unsigned products do."""
    if width <= WIDTH:
        return site * weight(position)
    whole, half = F.lit(str(1 << 64)).cast("decimal(38,0)"), F.lit(str(1 << 63)).cast("decimal(38,0)")
    wrapped = (site.cast("decimal(20,0)") * weight(position).cast("decimal(3,0)")) % whole
    return F.when(wrapped >= half, wrapped - whole).when(wrapped < -half, wrapped + whole).otherwise(wrapped).cast("bigint")


def stack_signature(frames: Column, width: int = WIDTH, depth_aware: bool = False) -> Column:
    """Exclusive or over the digests of a stack's frames, outermost first. depth_aware puts each frame's depth into its digest, so
    that recursion can't cancel. An empty or null stack gives 0."""
    if depth_aware:
        digests = F.transform(frames, lambda f, i: site_digest(F.concat(i.cast("string"), F.lit("|"), f.cast("string")), width))
    else:
        digests = F.transform(frames, lambda f: site_digest(f.cast("string"), width))
    return F.coalesce(F.aggregate(digests, F.lit(0).cast("bigint"), lambda a, d: a.bitwiseXOR(d)), F.lit(0).cast("bigint"))
