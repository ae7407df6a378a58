"""Near-duplicate groups by an inverted join on signature coordinates.

Each document's distinct word shingles give K MinHash values.  Documents with
the same shingle set are one class.  A class is posted under its (coordinate,
value) pairs; two classes at the wanted similarity agree on at least
``threshold`` of K coordinates, but for a chance below ``MISS``.  So

* a value that one class alone holds can't be an agreement, and a class with
  fewer than ``threshold`` shared values has no partner at all;
* with every class's values in one order, rarest first, partners share a value
  among the first K - threshold + 1; only this prefix is posted, and of it only
  the values that others hold too.

A pair that meets in a prefix list is counted on: the agreements of both classes
on all K coordinates, and only pairs at or above the threshold go to the full
shingle sets, which confirm a link.  Merging skips what can't add a link: a list
whose members are all in one component is passed over, and so are the members that
share the component of whom they would meet.

Posting lists never yield all their pairs.  In each of a few rounds every list
names one hub (first the member whose values are held most, later the first in a
hashed order of that round), which meets the members of other components; links
join components.  In the lists still open after that, members of different
components meet in blocks: first with their coordinates alone, which tells the
members that have any partner at or above the threshold in another component, then
only these with their full sets.  A pair is taken only in the list of its first
common prefix value.  No pair, list or candidate is capped.

Lists that hold a large part of all postings are few by arithmetic; their hubs are
broadcast to their members (``crowds``), so that no task gets such a list.

Defined results: null and empty texts have an empty set, stand alone and are
kept; a text with fewer words than a shingle is one shingle of all its words;
rows that repeat a doc_id with the same text are one document; an empty table
gives an empty result; a text of any length is one set.  Rows that share a doc_id but
not the text are documents of their own, each in the group of its own set.  Rows with a
null id are linked like any others; a group in which all ids are null has a null
component, and all its rows stay.  Only id and text are read; other columns may have
any name.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracerules.llm import crowds
from tracerules.operators.components import components
from tracerules.llm.exact_dedup import without
from tracerules.llm.words import LOWER, NOT_BLANK, Chunk, chunks, mix, spans, word_hashes
from tracerules.sources.scratch import Scratch

#: Chance that a pair exactly at the similarity has too few agreements.
MISS = 1e-5
#: Survivors' ids that may be broadcast to read their texts; more are joined by a shuffle.
MOST_BROADCAST = 500_000
#: Members of one block when an open list is compared within itself.
BLOCK = 512


@dataclass(frozen=True)
class NearConfig:
    """Link when ``den * |A and B| >= num * |A or B|`` over ``shingle``-word shingles."""

    shingle: int = 5
    num: int = 80
    den: int = 100
    coordinates: int = 64
    rounds: int = 4
    seed: int = 20

    @property
    def threshold(self) -> int:
        """Largest t with P[Binomial(K, num/den) < t] <= MISS."""
        k, p, below, t = self.coordinates, self.num / self.den, 0.0, 0
        while t < k:
            below += math.comb(k, t) * p**t * (1 - p) ** (k - t)
            if below > MISS:
                break
            t += 1
        return max(1, t)

    @property
    def prefix(self) -> int:
        return self.coordinates - self.threshold + 1


def shingle_sets(chunk: Chunk, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each document, one after the other, and their bounds."""
    data = LOWER[chunk.data]
    starts, ends, cut = spans(Chunk(chunk.first, data, chunk.offsets), NOT_BLANK)
    words = word_hashes(data, starts, ends)
    n = len(words)
    counts = np.diff(cut)
    rolled = words.copy()
    for k in range(1, size):
        m = max(0, n - k)
        rolled[:m] = mix(rolled[:m] * np.uint64(3) + words[k : k + m])
    keep = np.zeros(n, bool)
    full = counts >= size
    if full.any():
        lead = np.repeat(cut[:-1][full], counts[full] - size + 1)
        step = np.arange(len(lead)) - np.repeat(np.cumsum(counts[full] - size + 1) - (counts[full] - size + 1), counts[full] - size + 1)
        keep[lead + step] = True
    for i in np.flatnonzero((counts > 0) & ~full):
        h = words[cut[i] : cut[i + 1]]
        one = h[:1].copy()
        for x in h[1:]:
            one = mix(one * np.uint64(3) + x)
        rolled[cut[i]] = mix(one + np.uint64(len(h)))
        keep[cut[i]] = True
    doc = np.repeat(np.arange(chunk.size), counts)[keep]
    got = rolled[keep]
    order = np.lexsort((got, doc))
    doc, got = doc[order], got[order]
    new = np.ones(len(got), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (got[1:] != got[:-1])
    doc, got = doc[new], got[new]
    return got, np.searchsorted(doc, np.arange(chunk.size + 1))


def signatures(sets: np.ndarray, bounds: np.ndarray, k: int, seed: int) -> np.ndarray:
    """K MinHash values of each document as rows; an empty set's row is zero."""
    rng = np.random.default_rng(seed)
    by, add = rng.integers(1, 2**63, k, dtype=np.uint64) | np.uint64(1), rng.integers(1, 2**63, k, dtype=np.uint64)
    out = np.zeros((len(bounds) - 1, k), np.uint64)
    some = np.flatnonzero(np.diff(bounds))
    if len(some):
        for i in range(k):
            out[some, i] = np.minimum.reduceat(sets * by[i] + add[i], bounds[:-1][some])
        out[some] = mix(out[some] + np.arange(k, dtype=np.uint64))
    return out


def _sketcher(config: NearConfig):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column("text")):
                sets, bounds = shingle_sets(chunk, config.shingle)
                rows = signatures(sets, bounds, config.coordinates, config.seed)
                # Two independent sums of mixed hashes name the set.
                total = [np.concatenate([[np.uint64(0)], np.cumsum(mix(sets ^ np.uint64(s)))]) for s in (0x5851F42D4C957F2D, 0x14057B7EF767814F)]
                marks = [(t[bounds[1:]] - t[bounds[:-1]]).view(np.int64) for t in total]
                ids, keys = (batch.column(c).slice(chunk.first, chunk.size) for c in ("doc_id", "text_key"))
                ends = np.arange(0, rows.size + 1, config.coordinates, dtype=np.int32)
                values = pa.ListArray.from_arrays(pa.array(ends), pa.array(rows.reshape(-1).view(np.int64)))
                yield pa.RecordBatch.from_arrays([ids, keys, pa.array(np.diff(bounds)), *map(pa.array, marks), values], ["doc_id", "text_key", "n_shingles", "mark_a", "mark_b", "signature"])

    return run


def _set_maker(config: NearConfig):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column("text")):
                sets, bounds = shingle_sets(chunk, config.shingle)
                values = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(sets.view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column("rep").slice(chunk.first, chunk.size), values], ["rep", "shingles"])

    return run


class _Meeting:
    """Members of one (list, block, block) group and the pairs of them that agree often enough.

    A pair counts if it is of two components and has this list's value first in common."""

    def __init__(self, table: pa.Table, config: NearConfig) -> None:
        token = np.int64(table.column("token")[0].as_py()).view(np.uint64)
        self.config = config
        self.side = table.column("side").to_numpy()
        self.one_block = table.column("block_a")[0].as_py() == table.column("block_b")[0].as_py()
        self.reps = table.column("rep").to_numpy()
        self.names, self.own, counts = np.unique(table.column("component").to_numpy(), return_inverse=True, return_counts=True)
        self.most = self.own == np.argmax(counts)
        self.sig = table.column("signature").combine_chunks().flatten().to_numpy().view(np.uint64).reshape(-1, config.coordinates)
        prefix = table.column("prefix").combine_chunks()
        tag = mix(np.arange(len(self.reps), dtype=np.uint64))
        tags = np.repeat(tag, prefix.value_lengths().to_numpy())
        self.in_prefix = np.isin(self.sig ^ tag[:, None], prefix.flatten().to_numpy().view(np.uint64) ^ tags)
        self.is_token = self.sig == token

    def _between(self, a: np.ndarray, b: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        out = []
        step = max(1, (8 << 20) // max(1, len(b) * self.config.coordinates))
        for lo in range(0, len(a), step):
            rows = a[lo : lo + step]
            same = self.sig[rows][:, None, :] == self.sig[b][None, :, :]
            i, j = np.nonzero((same.sum(axis=2) >= self.config.threshold) & (self.own[rows][:, None] != self.own[b][None, :]))
            # The first common prefix value must be this list's.
            common = same[i, j] & self.in_prefix[rows[i]] & self.in_prefix[b[j]]
            mine = self.is_token[rows[i], common.argmax(axis=1)] & common.any(axis=1)
            i, j = i[mine], j[mine]
            out.append((same[i, j].sum(axis=1), rows[i], b[j]))
        return out

    def pairs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Agreements and both members of every pair; members of the largest component don't meet each other."""
        a = np.flatnonzero(self.side == 0)
        b = a if self.one_block else np.flatnonzero(self.side == 1)
        found = self._between(a[~self.most[a]], b) + self._between(a[self.most[a]], b[~self.most[b]])
        return tuple(np.concatenate([f[k] for f in found]) if found else np.zeros(0, np.int64) for k in range(3))


def _block_partners(config: NearConfig):
    """Of one group, the members in any pair."""

    def run(table: pa.Table) -> pa.Table:
        meeting = _Meeting(table, config)
        _, i, j = meeting.pairs()
        at = pa.array(np.unique(np.concatenate([i, j])), pa.int64())
        return table.select(["token", "block_a", "block_b", "side", "component", "rep"]).take(at)

    return run


def _block_links(config: NearConfig):
    """Links of one group, as many as join its components.

    Most agreements come first, and pairs already joined need no test.  The full sets
    travel along, so that nothing but the similarity itself joins or rejects."""

    def run(table: pa.Table) -> pa.Table:
        meeting = _Meeting(table, config)
        held = table.column("shingles").combine_chunks()
        root = list(range(len(meeting.names)))

        def find(x: int) -> int:
            while root[x] != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        count, left, right = meeting.pairs()
        sets, out = {}, []
        for at in np.lexsort((right, left, -count)):
            i, j = int(left[at]), int(right[at])
            x, y = find(meeting.own[i]), find(meeting.own[j])
            if x == y:
                continue
            for k in (i, j):
                if k not in sets:
                    sets[k] = held[k].values.to_numpy()
            m, n = len(sets[i]), len(sets[j])
            if config.den * min(m, n) < config.num * max(m, n):
                continue
            both = len(np.intersect1d(sets[i], sets[j], assume_unique=True))
            if config.den * both >= config.num * (m + n - both):
                root[x] = y
                out.append((min(meeting.reps[i], meeting.reps[j]), max(meeting.reps[i], meeting.reps[j])))
        return pa.table({"a": pa.array([x for x, _ in out], pa.int64()), "b": pa.array([y for _, y in out], pa.int64())})

    return run


def _agreeing(pairs: DataFrame, coords: DataFrame, config: NearConfig) -> DataFrame:
    """Pairs that agree on at least ``threshold`` coordinates."""
    left = coords.select(F.col("rep").alias("a"), F.col("signature").alias("sig_a"))
    right = coords.select(F.col("rep").alias("b"), F.col("signature").alias("sig_b"))
    same = F.size(F.filter(F.zip_with("sig_a", "sig_b", lambda x, y: x == y), lambda s: s))
    return pairs.join(left, "a").join(right, "b").where(same >= config.threshold).select("a", "b")


def _confirmed(pairs: DataFrame, sets: DataFrame, config: NearConfig) -> DataFrame:
    """Pairs linked on their full sets."""
    left = sets.select(F.col("rep").alias("a"), F.col("shingles").alias("set_a"))
    right = sets.select(F.col("rep").alias("b"), F.col("shingles").alias("set_b"))
    n_a, n_b = F.size("set_a"), F.size("set_b")
    could = (config.den * F.least(n_a, n_b) >= config.num * F.greatest(n_a, n_b))
    both = F.size(F.array_intersect("set_a", "set_b"))
    return pairs.join(left, "a").join(right, "b").where(could).where(config.den * both >= config.num * (n_a + n_b - both)).select("a", "b")


def near_duplicates(docs: DataFrame, config: NearConfig = NearConfig(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id, kept (doc_id = component_id) and text_key (a hash of the text) of every document."""
    spark = docs.sparkSession
    work = Scratch(spark, "near")
    own = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.coalesce(F.col(f"`{text_col}`"), F.lit("")).alias("text"))
    own = own.withColumn("text_key", F.xxhash64("text"))
    sketches = work.save(own.mapInArrow(_sketcher(config), "doc_id long, text_key long, n_shingles long, mark_a long, mark_b long, signature array<long>"), "sketches")
    marks = ["n_shingles", "mark_a", "mark_b"]
    # Equal sets have equal signatures.
    # A class is known by a number of its own; one row of it, by id and text, is where its set is read.
    pick = F.coalesce(F.min_by("text_key", "doc_id"), F.min("text_key")).alias("pick")
    grouped = sketches.where("n_shingles > 0").groupBy(*marks).agg(F.min("doc_id").alias("least_id"), pick, F.first("signature").alias("signature"))
    classes = work.save(grouped.withColumn("rep", F.monotonically_increasing_id()), "classes")
    rep_sig = classes.select("rep", "signature")
    posted = rep_sig.select("rep", F.explode("signature").alias("token"))
    often = work.save(posted.groupBy("token").agg(F.count(F.lit(1)).alias("held")).where("held > 1"), "often")
    # Both sides come straight from a table, so that a value with many holders is split at run time.
    shared = posted.join(often, "token")
    ranked = shared.groupBy("rep").agg(F.array_sort(F.collect_list(F.struct("held", "token"))).alias("all")).where(F.size("all") >= config.threshold)
    # Values held alone come first in the order, so the prefix has room for so many shared ones.
    room = F.size("all") - F.lit(config.threshold) + 1
    # A class most of whose values many others hold lies in the middle of its crowd.
    central = F.aggregate("all", F.lit(0).cast("long"), lambda s, x: s + x["held"])
    prefixes = work.save(ranked.select("rep", F.transform(F.slice("all", F.lit(1), room), lambda x: x["token"]).alias("prefix"), central.alias("central")), "prefixes")
    work.drop("often")
    lists = work.save(prefixes.select("rep", F.explode("prefix").alias("token")), "lists")
    coords = work.save(prefixes.select("rep", "prefix").join(rep_sig, "rep"), "coords")
    n_wanted = prefixes.count()
    wanted = classes.join(prefixes.select("rep"), "rep").select("rep", "least_id", "pick")
    wanted = F.broadcast(wanted) if n_wanted <= MOST_BROADCAST else wanted
    texts = own.join(wanted, (F.col("text_key") == F.col("pick")) & F.col("doc_id").eqNullSafe(F.col("least_id"))).select("rep", "text")
    sets = work.save(texts.mapInArrow(_set_maker(config), "rep long, shingles array<long>"), "sets")
    if sets.count() > n_wanted:
        # Rows that repeat id and text give one set.
        sets = work.save(sets.dropDuplicates(["rep"]), "sets_once")
    labels = work.save(prefixes.select("rep", F.col("rep").alias("component"), "central"), "labels0")
    for r in range(config.rounds):
        lists, pairs = _hub_pairs(lists, labels, r, work)
        labels = _joined(_confirmed(_agreeing(pairs, coords, config), sets, config), labels, work, r + 1)
        work.drop(f"met{r - 1}", f"members{r}", f"hubs{r}", f"edges{r}")
    links = work.save(_open_links(lists, labels, coords.select("rep", "prefix"), coords.select("rep", "signature"), sets, work, config), "links")
    labels = _joined(links, labels, work, config.rounds + 1)
    found = classes.drop("signature", "pick").join(labels.select("rep", "component"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    least = found.groupBy("component").agg(F.min("least_id").alias("component_id"))
    group = found.join(least, "component").select(*marks, "component_id")
    out = sketches.drop("signature").join(group, marks, "left")
    # Only empty sets have no class.
    component = F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.col("doc_id").eqNullSafe(component).alias("kept"), "text_key")


def _hub_pairs(lists: DataFrame, labels: DataFrame, r: int, work: Scratch) -> tuple[DataFrame, DataFrame]:
    """Lists still open, and pairs of their hub of this round with members of other components."""
    members = work.save(lists.join(labels, "rep"), f"members{r}")
    # One number, so that the aggregation stays one of fixed-size values; equal sums are told apart by a hash.
    rank = F.xxhash64(F.lit(r), F.col("rep")) if r else F.pmod(F.xxhash64("rep"), F.lit(1 << 20)) - F.col("central") * (1 << 20)
    hubs = members.groupBy("token").agg(F.min_by("rep", rank).alias("hub"), F.min("component").alias("lo"), F.max("component").alias("hi"), F.count(F.lit(1)).alias("size")).where("lo <> hi")
    hubs = work.save(hubs.join(labels.select(F.col("rep").alias("hub"), F.col("component").alias("hub_component")), "hub").select("token", "hub", "hub_component", "size"), f"hubs{r}")
    met = crowds.joined(members, hubs, "token", crowds.is_crowd(F.col("size"), members.count()))
    met = work.save(met.select("rep", "token", "hub", (F.col("component") != F.col("hub_component")).alias("apart")), f"met{r}")
    pairs = met.where("apart").select(F.least("rep", "hub").alias("a"), F.greatest("rep", "hub").alias("b")).distinct()
    return met.select("rep", "token"), pairs


MEETING = ["token", "block_a", "block_b"]


def _open_links(lists: DataFrame, labels: DataFrame, prefixes: DataFrame, signatures: DataFrame, sets: DataFrame, work: Scratch, config: NearConfig) -> DataFrame:
    """Links between components that still share a list, from comparing its members block by block."""
    members = work.save(lists.join(labels.select("rep", "component"), "rep"), "open_members")
    still = members.groupBy("token").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count(F.lit(1)).alias("size")).where("lo <> hi")
    still = work.save(still.select("token", "size", F.ceil(F.col("size") / BLOCK).cast("int").alias("blocks")), "open_lists")
    rows = crowds.joined(members, still, "token", crowds.is_crowd(F.col("size"), members.count()))
    rows = work.save(rows.withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int")), "open")
    # Each member meets every block of its list once; (a, b) with a <= b names the meeting.
    met = rows.select("token", "rep", "component", "block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    met = met.select("token", "rep", "component", F.least("block", "other").alias("block_a"), F.greatest("block", "other").alias("block_b"), (F.col("block") > F.col("other")).cast("int").alias("side"))
    with_coords = lambda rows: rows.join(prefixes, "rep").join(signatures, "rep")
    partners = with_coords(met).groupBy(*MEETING).applyInArrow(_block_partners(config), "token long, block_a int, block_b int, side int, component long, rep long")
    partners = work.save(partners, "partners")
    return with_coords(partners).join(sets, "rep").groupBy(*MEETING).applyInArrow(_block_links(config), "a long, b long")


def _joined(links: DataFrame, labels: DataFrame, work: Scratch, r: int) -> DataFrame:
    """Labels after the links: components of components."""
    to = labels.select(F.col("rep").alias("a"), F.col("component").alias("ca"))
    other = labels.select(F.col("rep").alias("b"), F.col("component").alias("cb"))
    edges = links.join(to, "a").join(other, "b").where("ca <> cb").select(F.least("ca", "cb").alias("a"), F.greatest("ca", "cb").alias("b")).distinct()
    edges = work.save(edges, f"edges{r}")
    roots = components(edges, work, f"round{r}")
    out = labels.join(roots.select(F.col("node").alias("component"), "root"), "component", "left").select("rep", F.coalesce("root", "component").alias("component"), "central")
    return work.save(out, f"labels{r}")


def deduplicated(docs: DataFrame, config: NearConfig = NearConfig(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose document stays, with all their columns; of rows that repeat id and text one stays."""
    decided = near_duplicates(docs, config, id_col, text_col)
    text_key = F.xxhash64(F.coalesce(F.col(f"`{text_col}`"), F.lit("")))
    return without(docs, decided, {"doc_id": F.col(f"`{id_col}`").cast("long"), "text_key": text_key})
