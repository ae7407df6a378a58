"""From wide job rows to transactions: items, dictionary, one-hot forms."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.operators.bins import bin_item, exact_edges, freq_edges, ntile_bins, std_values, width_edges
from tracerules.operators.groups import activity_classes, category_item, common_values
from tracerules.operators.held import held
from tracerules.spec import DEFAULT, Activity, Category, Config, Numeric, Trace


class KeywordLost(ValueError):
    """The keyword is no item of the mining database."""


@dataclass
class Encoded:
    """tx(tid, items: sorted array of ids); dictionary(item_id, item, feature, n, share, dropped, reason)."""

    tx: DataFrame
    dictionary: DataFrame
    names: list[str]
    n: int
    feature_edges: dict[str, list[float]]

    def id_of(self, item: str) -> int:
        if item in self.names:
            return self.names.index(item)
        row = self.dictionary.where(F.col("item") == item).first()
        raise KeywordLost(f"{item}: " + (row["reason"] if row else "no job has it"))


def edges_of(jobs: DataFrame, features: tuple[Numeric, ...], std: dict[str, float], accuracy: int | None = None) -> dict[str, list[float]]:
    """Edges as numbers on the driver (a few for each feature), so that plans hold literals; exact, or by sketches of ``accuracy``."""
    out: dict[str, list[float]] = {}
    freq, width = [f for f in features if f.method == "freq"], [f for f in features if f.method == "width"]
    if freq:
        out |= {r["feature"]: r["edges"] or [] for r in freq_edges(jobs, freq, std, accuracy).collect()} if accuracy else exact_edges(jobs, freq, std)
    if width:
        out |= {r["feature"]: r["edges"] or [] for r in width_edges(jobs, width).collect()}
    return {k: [e for e in v if e is not None] for k, v in out.items()}


def items_long(jobs: DataFrame, trace: Trace, config: Config = DEFAULT) -> tuple[DataFrame, dict[str, list[float]]]:
    """job_id and ``found``: the array of item names of every job; also the edges used."""
    numeric = tuple(f for f in trace.features if isinstance(f, Numeric))
    std = std_values(jobs, numeric)
    edges = edges_of(jobs, numeric, std, config.edge_accuracy)
    for f in numeric:
        if f.method == "ntile":
            jobs = jobs.join(ntile_bins(jobs, f, "job_id").select("job_id", F.col("bin").alias(f"__nt_{f.name}")), "job_id", "left")
    for f in trace.features:
        if isinstance(f, Activity):
            classes = activity_classes(jobs, f).select(F.col("value").alias(f"__v_{f.name}"), F.col("class").alias(f"__c_{f.name}"))
            jobs = jobs.join(classes, F.col(f.name) == F.col(f"__v_{f.name}"), "left")
    columns = []
    for f in trace.features:
        if isinstance(f, Numeric):
            columns.append(F.concat(F.lit(f"{f.name} = Bin"), F.col(f"__nt_{f.name}").cast("string")) if f.method == "ntile" else bin_item(f, edges.get(f.name, []), std))
        elif isinstance(f, Category):
            common = [r["value"] for r in common_values(jobs, f.name, f.min_share).collect()] if f.min_share else None
            columns.append(category_item(f, common))
        else:
            columns.append(F.concat(F.lit(f"{f.name} = "), F.col(f"__c_{f.name}")))
    return jobs.select("job_id", F.array_compact(F.array(*columns)).alias("found")), edges


def dictionary(items: DataFrame, n: int, config: Config = DEFAULT) -> DataFrame:
    """All items with counts; ids are given in the order of names to items that stay."""
    counts = items.select(F.explode("found").alias("item")).groupBy("item").agg(F.count(F.lit(1)).alias("n"))
    over = F.lit(False)
    if config.max_item_share is not None:
        num, den = config.max_item_share
        over = (F.col("n") * den > F.lit(num * n)) & ~F.col("item").isin(*config.protect, "")
    out = counts.withColumn("dropped", over).withColumn("reason", F.when(over, F.lit("in too many jobs")))
    out = out.withColumn("feature", F.split("item", " = ")[0]).withColumn("share", F.col("n").cast("double") / F.lit(float(max(1, n))))
    return out.select("item", "feature", "n", "share", "dropped", "reason")


def encode(jobs: DataFrame, trace: Trace, config: Config = DEFAULT) -> Encoded:
    """Discretise, group, count, drop ubiquitous items and number the rest.

    Order: edges and classes come from the given jobs, so a subset is encoded anew."""
    jobs = held(jobs)
    items, edges = items_long(jobs, trace, config)
    items = held(items)
    n = items.count()
    words = held(dictionary(items, n, config))
    names = [r["item"] for r in words.where(~F.col("dropped")).orderBy("item").select("item").collect()]
    # The dictionary has as many rows as there are items: bins and classes, not values.
    number = F.create_map(*[F.lit(x) for i, item in enumerate(names) for x in (item, i)]) if names else F.lit(None).cast("map<string,int>")
    ids = F.array_sort(F.array_compact(F.transform("found", lambda x: number[x])))
    tx = items.select(F.col("job_id").alias("tid"), ids.cast("array<int>").alias("items"))
    numbered = words.withColumn("item_id", number[F.col("item")])
    return Encoded(tx, numbered.select("item_id", "item", "feature", "n", "share", "dropped", "reason"), names, n, edges)


def one_hot(enc: Encoded) -> DataFrame:
    """A boolean column for each kept item."""
    return enc.tx.select("tid", *[F.array_contains("items", i).alias(name) for i, name in enumerate(enc.names)])


def masks(enc: Encoded) -> DataFrame:
    """Items as words of 64 bits: ``mask`` is the array of words."""
    words = max(1, -(-len(enc.names) // 64))

    def word(w: int):
        bits = F.filter("items", lambda x: (x >= 64 * w) & (x < 64 * (w + 1)))
        return F.aggregate(bits, F.lit(0).cast("long"), lambda m, x: m.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), x - 64 * w)))

    return enc.tx.select("tid", F.array(*map(word, range(words))).alias("mask"))


def collapse(tx: DataFrame) -> DataFrame:
    """Equal transactions become one with a weight."""
    return tx.groupBy("items").agg(F.count(F.lit(1)).alias("weight"))


def distinct_share(tx: DataFrame) -> float:
    """About how many of the transactions differ: below a half, collapsing pays."""
    row = tx.agg(F.approx_count_distinct(F.xxhash64("items")).alias("d"), F.count(F.lit(1)).alias("n")).first()
    return row["d"] / row["n"] if row["n"] else 1.0
