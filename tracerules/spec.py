"""What a user states: features of a trace, and the thresholds of the workflow."""

from __future__ import annotations

from collections.abc import Callable, Mapping
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Numeric:
    """A continuous column in ``bins`` bins; values in ``zero`` become an item of their own.

    method: ``freq`` (value-determined quantile edges), ``width`` (equal intervals)
    or ``ntile`` (equal counts that split equal values).  ``edges``: quantiles over
    the values that are no spike (default) or over all.
    """

    name: str
    bins: int = 4
    method: str = "freq"
    zero: str | None = None
    eps: float = 0.0
    #: A value held by at least this share of jobs and equal to the median becomes ``Std``; None: no such item.
    std_share: float | None = None
    edges: str = "nonspike"


@dataclass(frozen=True)
class Category:
    """A nominal column; ``missing`` names the item of null (None: no item).

    ``families`` maps values to a family; values below ``min_share`` of jobs merge into ``other``.
    """

    name: str
    missing: str | None = None
    families: Mapping[str, str] | tuple[tuple[str, str], ...] | None = None
    min_share: float | None = None
    other: str = "rare"

    def __post_init__(self) -> None:
        if self.families is not None:
            object.__setattr__(self, "families", tuple(sorted(dict(self.families).items())))


@dataclass(frozen=True)
class Activity:
    """A column with many values, by how many jobs each has: the most active ones make ``top`` of the jobs."""

    name: str
    top: float = 0.25
    bottom: float | None = 0.25
    labels: tuple[str, str] = ("Frequent", "New")


Feature = Numeric | Category | Activity


@dataclass(frozen=True)
class Trace:
    name: str
    jobs: Callable[[SparkSession, str], DataFrame]
    jobs_sql: str
    features: tuple[Feature, ...]
    keywords: tuple[str, ...] = ()

    def but(self, **other) -> Trace:
        return Trace(**{"name": self.name, "jobs": self.jobs, "jobs_sql": self.jobs_sql, "features": self.features, "keywords": self.keywords} | other)


@dataclass(frozen=True)
class Config:
    """Thresholds, the same for every trace; ratios are (numerator, denominator) so that all tests are exact."""

    min_support: tuple[int, int] = (5, 100)
    max_len: int = 5
    min_lift: tuple[int, int] = (3, 2)
    min_confidence: tuple[int, int] = (0, 1)
    c_lift: tuple[int, int] = (3, 2)
    c_supp: tuple[int, int] = (3, 2)
    #: Items in more than this share of jobs are dropped; None keeps all.
    max_item_share: tuple[int, int] | None = (80, 100)
    #: Items that are never dropped as ubiquitous.
    protect: tuple[str, ...] = ()
    method: str = "vertical"
    #: None: exact bin edges; a number: sketches of bounded size, off by at most a share of 1/edge_accuracy of the jobs.
    edge_accuracy: int | None = None
    extra: dict = field(default_factory=dict, hash=False, compare=False)

    def min_count(self, n: int) -> int:
        """Least frequent count: support is inclusive."""
        return max(1, -(-self.min_support[0] * n // self.min_support[1]))


DEFAULT = Config()
