"""Tables that several plans read, kept in the executors until they are let go.

Plans are lazy, so an operator can't know when the last reader of what it persisted is
done; its caller can: ``with holding():`` lets go of everything persisted inside."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame

_HELD: list[DataFrame] = []


def held(df: DataFrame) -> DataFrame:
    """The persisted table, noted for ``release``."""
    out = df.persist()
    _HELD.append(out)
    return out


def release(since: int = 0) -> None:
    """Let go of all tables held after the first ``since``."""
    while len(_HELD) > since:
        df = _HELD.pop()
        # A table of a session that has ended went with it.
        if df.sparkSession.sparkContext._jsc is not None:
            df.unpersist()


@contextmanager
def holding() -> Iterator[None]:
    since = len(_HELD)
    try:
        yield
    finally:
        release(since)
