"""Discretisation: quantile edges, equal width, ranks, and spikes of their own."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracerules.operators.held import held, holding
from tracerules.operators.ranks import ordered_sum
from tracerules.spec import Numeric


def spike_of(f: Numeric, std: float | None = None) -> Column | None:
    """Item label of a value that is a spike, else null; None if the feature has no spike."""
    x = F.col(f.name).cast("double")
    cases = []
    if f.zero is not None:
        cases.append((F.abs(x) <= f.eps, f.zero))
    if std is not None:
        cases.append((x == std, "Std"))
    if not cases:
        return None
    out = F.when(cases[0][0], cases[0][1])
    for test, label in cases[1:]:
        out = out.when(test, label)
    return out


def std_values(df: DataFrame, features: Sequence[Numeric]) -> dict[str, float]:
    """Features whose median is held by enough jobs: the standard request."""
    asked = [f for f in features if f.std_share is not None]
    if not asked:
        return {}
    medians = exact_quantiles(df, [(f.name, F.col(f.name).cast("double"), [0.5]) for f in asked])
    found = [f for f in asked if medians[f.name]]
    if not found:
        return {}
    x = lambda f: F.col(f.name).cast("double")
    counts = [c for k, f in enumerate(found) for c in (F.count_if(x(f) == F.lit(medians[f.name][0])).alias(f"at{k}"), F.count(x(f)).alias(f"n{k}"))]
    row = df.agg(*counts).first()
    return {f.name: medians[f.name][0] for k, f in enumerate(found) if row[f"at{k}"] >= f.std_share * row[f"n{k}"]}


def exact_quantiles(df: DataFrame, columns: Sequence[tuple[str, Column, Sequence[float]]]) -> dict[str, list[float]]:
    """Exact interpolated quantiles of (name, values, shares) for any number of columns of any size; [] where all is null.

    One pass turns all columns into (column, value) pairs, which are counted before the
    shuffle, range-partitioned, and summed in order: no task holds a column.  The driver gets
    one total a partition and the values at the wanted places."""
    pairs = F.array(*[F.struct(F.lit(k).alias("k"), x.cast("double").alias("x")) for k, (_, x, _) in enumerate(columns)])
    counts = df.select(F.inline(pairs)).where("x is not null").groupBy("k", "x").agg(F.count(F.lit(1)).alias("c"))
    with holding():
        placed = held(ordered_sum(counts, ["k", "x"], F.col("c"), "before"))
        sizes = {r["k"]: (r["base"], r["n"]) for r in placed.groupBy("k").agg(F.min("before").alias("base"), F.sum("c").alias("n")).collect()}
        at = {k: [(sizes[k][1] - 1) * s for s in columns[k][2]] for k in sizes}
        wanted = sorted({sizes[k][0] + min(sizes[k][1] - 1, int(p) + d) for k in at for p in at[k] for d in (0, 1)})
        there = F.exists(F.array(*[F.lit(p).cast("long") for p in wanted]), lambda p: (F.col("before") <= p) & (p < F.col("before") + F.col("c")))
        rows = [(r["before"], r["c"], r["x"]) for r in placed.where(there).collect()] if wanted else []
    value = {p: x for before, c, x in rows for p in wanted if before <= p < before + c}
    out: dict[str, list[float]] = {name: [] for name, _, _ in columns}
    for k, places in at.items():
        base, n = sizes[k]
        for p in places:
            low, high = value[base + int(p)], value[base + min(n - 1, int(p) + 1)]
            out[columns[k][0]].append(low if p == int(p) or low == high else (int(p) + 1 - p) * low + (p - int(p)) * high)
    return out


def edge_values(f: Numeric, std: dict[str, float]) -> Column:
    """The values that edges are taken over: null where a spike is left out."""
    x = F.col(f.name).cast("double")
    spike = spike_of(f, std.get(f.name))
    return x if spike is None or f.edges == "all" else F.when(spike.isNull(), x)


def _shares(f: Numeric) -> list[float]:
    return [k / f.bins for k in range(1, f.bins)]


def freq_edges(df: DataFrame, features: Sequence[Numeric], std: dict[str, float] | None = None, accuracy: int | None = None) -> DataFrame:
    """(feature, edges) of equal-frequency bins by the aggregate functions, all features in one aggregation.

    Exact without ``accuracy``, but one task then holds the distinct values of every
    column, so for small tables only; with it, a mergeable sketch of bounded size, off by
    at most a share of 1/accuracy of the rows.  ``exact_edges`` is exact for any size.
    """
    std = std or {}

    def of(f: Numeric) -> Column:
        x = edge_values(f, std)
        return F.percentile_approx(x, _shares(f), accuracy) if accuracy else F.percentile(x, F.array(*map(F.lit, _shares(f))))

    row = df.agg(*[of(f).cast("array<double>").alias(f.name) for f in features])
    return row.select(F.inline(F.array(*[F.struct(F.lit(f.name).alias("feature"), F.col(f"`{f.name}`").alias("edges")) for f in features])))


def exact_edges(df: DataFrame, features: Sequence[Numeric], std: dict[str, float] | None = None) -> dict[str, list[float]]:
    """Edges of equal-frequency bins by ``exact_quantiles``, all features in one pass."""
    return exact_quantiles(df, [(f.name, edge_values(f, std or {}), _shares(f)) for f in features])


def ranked_edges(df: DataFrame, f: Numeric, std: dict[str, float] | None = None) -> list[float]:
    """The exact edges of one column."""
    return exact_edges(df, [f], std)[f.name]


def width_edges(df: DataFrame, features: Sequence[Numeric]) -> DataFrame:
    """(feature, edges) of equal intervals between the least and the largest value."""
    row = df.agg(*[c for k, f in enumerate(features) for c in (F.min(F.col(f.name).cast("double")).alias(f"lo{k}"), F.max(F.col(f.name).cast("double")).alias(f"hi{k}"))])
    cut = lambda k, f: F.array(*[F.col(f"lo{k}") + (F.col(f"hi{k}") - F.col(f"lo{k}")) * F.lit(float(i)) / F.lit(float(f.bins)) for i in range(1, f.bins)])
    return row.select(F.inline(F.array(*[F.struct(F.lit(f.name).alias("feature"), cut(k, f).alias("edges")) for k, f in enumerate(features)])))


def bin_number(value: Column, edges: Sequence[float]) -> Column:
    """1 + number of edges at or below the value: bins are closed on the left, a value on repeated edges goes up, empty bins get nobody."""
    out = F.lit(1)
    for e in edges:
        out = out + F.when(value >= F.lit(float(e)), 1).otherwise(0)
    return F.when(value.isNotNull(), out)


def ntile_bins(df: DataFrame, f: Numeric, key: str) -> DataFrame:
    """Equal counts by global rank (equal values may be split): adds ``bin``; ties go by ``key``."""
    placed = ordered_sum(df.where(F.col(f.name).isNotNull()), [f.name, key], F.lit(1).cast("long"), "__before")
    n = placed.count()
    size, extra = divmod(n, f.bins)
    edge = extra * (size + 1)
    at = F.col("__before")
    bin_ = F.when(at < edge, F.floor(at / F.lit(size + 1))).otherwise(F.lit(extra) + F.floor((at - edge) / F.lit(max(1, size)))) + 1
    return placed.withColumn("bin", bin_.cast("int")).drop("__before")


def bin_item(f: Numeric, edges: Sequence[float], std: dict[str, float] | None = None) -> Column:
    """``name = BinK`` or ``name = <spike>``; null gives no item."""
    x = F.col(f.name).cast("double")
    label = F.concat(F.lit("Bin"), bin_number(x, edges).cast("string"))
    spike = spike_of(f, (std or {}).get(f.name))
    return F.concat(F.lit(f"{f.name} = "), label if spike is None else F.coalesce(spike, label))
