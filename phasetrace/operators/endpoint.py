"""End-points relative to the own rank."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def relative(rank: Column, peer: Column) -> Column:
    """The signed offset of the peer, which ranks that do the same share wherever they stand."""
    return peer - rank


def to_relative(rank: Column, peer: Column, ranks: int, wrap: bool = True) -> Column:
    """The peer's offset from the rank; wrapped, the offset in 0..ranks-1 that leads there round the last rank."""
    return F.pmod(peer - rank, F.lit(ranks)) if wrap else peer - rank


def to_absolute(rank: Column, relative: Column, ranks: int, wrap: bool = True) -> Column:
    return F.pmod(rank + relative, F.lit(ranks)) if wrap else rank + relative
