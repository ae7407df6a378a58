"""Joins on keys of which a few may hold a large part of all rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A key is a crowd if it holds more than one of so many parts of all rows, so there are fewer crowds than this.
PARTS = 1000


def is_crowd(size: Column, total: int) -> Column:
    return size * PARTS > F.lit(total)


def joined(rows: DataFrame, side: DataFrame, key: str, crowd: Column) -> DataFrame:
    """Inner join of ``rows`` with ``side``, which has one row a key; ``crowd`` marks the side's crowds.

    Crowds are fewer than ``PARTS`` and are broadcast, so that their rows stay where they
    are; all others are joined by a shuffle in which no key holds a large part."""
    crowds = F.broadcast(side.where(crowd))
    there = rows.join(crowds, key)
    others = rows.join(crowds.select(key), key, "left_anti").join(side.where(~crowd), key)
    return there.unionByName(others)
