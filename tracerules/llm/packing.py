"""Packing of token sequences by a grouping genetic algorithm on islands.

Texts are tokenised once into pieces of at most ``capacity`` tokens.  A piece of
``capacity`` tokens is a sequence alone.  The others are dealt by the hash of a row
number into blocks of bounded size, so that repeated rows spread like any others; a
block is one packing problem, solved by a few islands that evolve apart and hand
their elites around between epochs.  Every island is a task's work of its own.

A chromosome is a list of bins, a bin the lengths in it: pieces of one length
stand for each other, so genes are lengths and their number is kept.  Crossover
injects whole well-filled bins of one parent at some place among the other's,
removes the bins that now hold a length too often, and places the lengths that lost
their place: first one or two of them are exchanged for a lesser length of a bin
that has room for them, then best-fit fills what room is left, and what still
lacks a place goes to new bins, each the largest length with the lengths that fill
it exactly, if any do.  Mutation empties the least filled bins and a few others.
Fitness is the mean of squared fills, which rises when full bins stay full.  The
first population is best-fit by falling length, the exact filling, and both in
shuffled forms, so no result is worse than best-fit decreasing.

Each block leaves a few part-filled bins.  Those are packed once more, over the
blocks: they are problems of the same kind with the old bins among the first
population, so that this never adds a bin either.

Defined results: null text is the empty text (the end id alone); only texts longer
than ``capacity`` are cut, whatever their length, and of their pieces the first is the
shorter one; repeated rows, and rows that share an id or have none, are packed each
on their own; an empty table gives an empty result; only id and text are read.
"""

from __future__ import annotations

import bisect
import random
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracerules.llm.tokens import default_tokenizer_path, encoded
from tracerules.sources.scratch import Scratch

Bins = list[list[int]]


@dataclass(frozen=True)
class PackConfig:
    capacity: int = 1024
    #: Pieces of one packing problem, about.
    block_pieces: int = 4096
    islands: int = 4
    epochs: int = 2
    generations: int = 8
    population: int = 6
    #: Packings an island hands on to its next epoch.
    elites: int = 2
    #: Bins that an island works on in an epoch.
    core_bins: int = 128
    #: Bins filled to less than this share of the capacity are packed once more with those of other blocks.
    loose: float = 0.97
    #: How often that is done.
    regroupings: int = 2


def _cutter(tokenizer: str, capacity: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for t in encoded(batch.column("text"), tokenizer):
                total = np.diff(t.bounds)
                count = -(-total // capacity)
                doc = np.repeat(np.arange(t.size), count)
                piece = np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count)
                # The first piece holds what the others leave.
                end = total[doc] - (count[doc] - 1 - piece) * capacity
                start = np.maximum(end - capacity, 0)
                sums = t.crcs(t.bounds[doc] + start, t.bounds[doc] + end)
                ids = batch.column("doc_id").take(pa.array(doc + t.first))
                yield pa.RecordBatch.from_arrays([ids, pa.array(piece, pa.int32()), pa.array(start), pa.array(end - start), pa.array(sums, pa.int64())], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return run


def token_pieces(docs: DataFrame, capacity: int, tokenizer: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, piece, start, length and ids_crc32 of every piece; of a long document the first piece is the shorter one."""
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return own.mapInArrow(_cutter(tokenizer or default_tokenizer_path(), capacity), "doc_id long, piece int, start long, length long, ids_crc32 long")


class Supply:
    """Lengths still to be placed, as counts and as bits: bit n is set while a length n is left."""

    def __init__(self, lengths: list[int], capacity: int) -> None:
        self.capacity = capacity
        self.count = Counter(lengths)
        self.left = len(lengths)
        self.bits = self.mirror = 0
        for n in self.count:
            self._flip(n)

    def _flip(self, n: int) -> None:
        self.bits ^= 1 << n
        self.mirror ^= 1 << (self.capacity - n)

    def take(self, n: int) -> int:
        self.count[n] -= 1
        self.left -= 1
        if not self.count[n]:
            self._flip(n)
        return n

    def give(self, n: int) -> None:
        if not self.count[n]:
            self._flip(n)
        self.count[n] += 1
        self.left += 1

    def largest(self, room: int) -> int:
        """The largest length that fits; 0 if none does."""
        return (self.bits & ((2 << room) - 1)).bit_length() - 1 if room > 0 and self.bits & ((2 << room) - 1) else 0

    def pair(self, room: int, rng: random.Random | None = None) -> tuple[int, int] | None:
        """Two lengths that fill the room exactly, with the largest possible one, or a random choice."""
        if room < 2:
            return None
        # Bit n: both n and room - n are left.
        both = self.bits & (self.mirror >> (self.capacity - room)) & ((1 << room) - 1)
        if room % 2 == 0 and self.count[room // 2] < 2:
            both &= ~(1 << (room // 2))
        if not both:
            return None
        if rng is not None:
            low = both & ((1 << rng.randint(room // 2 + 1, room)) - 1)
            both = low or both
        n = both.bit_length() - 1
        return n, room - n

    def filling(self, room: int, rng: random.Random | None = None) -> list[int]:
        """Lengths for a room: one or two that fill it, or the largest with two that fill the rest, or the largest that fit."""
        out = []
        while room > 0 and self.bits:
            n = self.largest(room)
            if not n:
                break
            if n == room:
                out.append(self.take(n))
                break
            if two := self.pair(room, rng):
                out += [self.take(n) for n in two]
                break
            done = False
            for _ in range(4):
                if not n:
                    break
                self.take(n)
                if two := self.pair(room - n, rng):
                    out += [n, *(self.take(x) for x in two)]
                    done = True
                    break
                self.give(n)
                n = self.largest(n - 1)
            if done:
                break
            n = self.take(self.largest(room))
            out.append(n)
            room -= n
        return out


def exact_fit(lengths: list[int], capacity: int, rng: random.Random | None = None) -> Bins:
    """Bins of the largest length left and those that fill the rest best."""
    supply, out = Supply(lengths, capacity), []
    while supply.bits:
        n = supply.take(supply.largest(capacity))
        out.append([n, *supply.filling(capacity - n, rng)])
    return out


def best_fit(lengths: list[int], capacity: int, bins: Bins | None = None, opens: bool = True) -> Bins | list[int]:
    """Put each length in the fullest bin that has room for it, in the order given; without ``opens`` return the lengths that need a new bin."""
    bins, rest = bins if bins is not None else [], []
    by_room: dict[int, list[int]] = {}
    for k, b in enumerate(bins):
        if (room := capacity - sum(b)) > 0:
            by_room.setdefault(room, []).append(k)
    rooms = sorted(by_room)
    for n in lengths:
        at = bisect.bisect_left(rooms, n)
        if at < len(rooms):
            room = rooms[at]
            k = by_room[room].pop()
            if not by_room[room]:
                del by_room[room]
                rooms.pop(at)
            bins[k].append(n)
        elif opens:
            room, k = capacity, len(bins)
            bins.append([n])
        else:
            rest.append(n)
            continue
        left = room - n
        if left:
            if left not in by_room:
                by_room[left] = []
                bisect.insort(rooms, left)
            by_room[left].append(k)
    return bins if opens else rest


def fitness(bins: Bins, capacity: int) -> float:
    return sum((sum(b) / capacity) ** 2 for b in bins) / len(bins) if bins else 0.0


def placed(bins: Bins, displaced: list[int], capacity: int, rng: random.Random) -> Bins:
    """The bins with the displaced lengths: by exchange, by best fit, and in new bins."""
    supply = Supply(displaced, capacity)
    for b in bins:
        free = capacity - sum(b)
        if not free or not supply.bits:
            continue
        for k, n in enumerate(b):
            room = free + n
            one = supply.largest(room)
            if one == room:
                b[k] = supply.take(one)
                supply.give(n)
                break
            if two := supply.pair(room):
                b[k : k + 1] = [supply.take(x) for x in two]
                supply.give(n)
                break
            if one > n:
                b[k] = supply.take(one)
                supply.give(n)
                free = room - one
    rest = best_fit(sorted(supply.count.elements(), reverse=True), capacity, bins, opens=False)
    return bins + min(best_fit(rest, capacity), exact_fit(rest, capacity, rng), key=len)


def crossed(giver: Bins, taker: Bins, capacity: int, rng: random.Random) -> Bins:
    """Child of two packings of the same lengths."""
    full = sorted(range(len(giver)), key=lambda k: -sum(giver[k]))[: max(1, len(giver) // 2)]
    gift = [list(giver[k]) for k in full if rng.random() < 0.5]
    over = Counter(n for b in gift for n in b)
    child, displaced = [], []
    # Bins of the taker that hold a length of the gift go, the least filled first.
    for b in sorted(taker, key=sum):
        if any(over[n] > 0 for n in b):
            for n in b:
                if over[n] > 0:
                    over[n] -= 1
                else:
                    displaced.append(n)
        else:
            child.append(list(b))
    at = rng.randint(0, len(child))
    return placed(child[:at] + gift + child[at:], displaced, capacity, rng)


def mutated(bins: Bins, capacity: int, rng: random.Random) -> Bins:
    """Empty some of the least filled bins and a few others, and place what was in them."""
    order = sorted(range(len(bins)), key=lambda k: sum(bins[k]))
    gone = set(order[: max(1, len(bins) // 20)]) | {rng.randrange(len(bins)) for _ in range(max(2, len(bins) // 20))}
    rest = [list(b) for k, b in enumerate(bins) if k not in gone]
    return placed(rest, [n for k in gone for n in bins[k]], capacity, rng)


def restricted(bins: Bins, lengths: list[int], capacity: int, rng: random.Random) -> Bins:
    """A packing of ``lengths`` with every bin that these lengths can make; the others are placed anew."""
    left, out = Counter(lengths), []
    for b in sorted(bins, key=sum, reverse=True):
        own = Counter(b)
        if all(left[n] >= k for n, k in own.items()):
            left -= own
            out.append(list(b))
    return placed(out, list(left.elements()), capacity, rng)


def evolved(lengths: list[int], start: list[Bins], config: PackConfig, seed: int) -> list[Bins]:
    """One island's population after an epoch, best first.

    The island works on ``core_bins`` bins of its best packing: the least filled ones
    and others drawn by its seed; the rest stand aside until the epoch ends."""
    if not lengths:
        return []
    rng, cap = random.Random(seed), config.capacity
    rank = lambda b: (len(b), -fitness(b, cap))
    known = sorted([p for p in start if p] or [best_fit(sorted(lengths, reverse=True), cap), exact_fit(lengths, cap)], key=rank)
    if len(known[0]) <= -(-sum(lengths) // cap):
        return known[:1]
    best = sorted(known[0], key=sum)
    loose, drawn = best[: config.core_bins // 2], best[config.core_bins // 2 :]
    rng.shuffle(drawn)
    core, aside = loose + drawn[: config.core_bins // 2], drawn[config.core_bins // 2 :]
    own = [n for b in core for n in b]
    lower = -(-sum(own) // cap)
    people = [core, *(restricted(p, own, cap, rng) for p in known[1 : config.population])]
    while len(people) < config.population and min(map(len, people)) > lower:
        kind = rng.random()
        if kind < 0.3:
            people.append(exact_fit(own, cap, rng))
        elif kind < 0.6:
            people.append(mutated(core, cap, rng))
        else:
            mixed = own[:]
            rng.shuffle(mixed)
            # Long ones first, but in a shuffled order among near equals.
            people.append(best_fit(sorted(mixed, key=lambda n: -(n // 64)), cap))
    people.sort(key=rank)
    for _ in range(config.generations):
        if len(people[0]) <= lower:
            break
        for _ in range(max(1, config.population // 2)):
            a, b = rng.sample(people[: max(2, len(people) // 2 + 1)], 2) if len(people) > 1 else (people[0], people[0])
            child = crossed(a, b, cap, rng)
            people.append(mutated(child, cap, rng) if rng.random() < 0.5 else child)
        people = sorted(people, key=rank)[: config.population]
    return [aside + p for p in people[: config.elites]]


def _flat(bins: Bins) -> list[int]:
    """A bin's lengths, then 0, and so on."""
    return [n for b in bins for n in (*b, 0)]


def _bins(flat: list[int]) -> Bins:
    out: Bins = [[]]
    for n in flat:
        if n:
            out[-1].append(int(n))
        else:
            out.append([])
    return out[:-1]


def _epoch(config: PackConfig, epoch: int):
    def run(df: pd.DataFrame) -> pd.DataFrame:
        row = df.iloc[0]
        lengths = [int(n) for n in row["lengths"]]
        start = [_bins(x) for x in row["people"]]
        people = evolved(lengths, start, config, hash((int(row["block"]), int(row["island"]), epoch)))
        return pd.DataFrame({"block": [row["block"]], "island": [row["island"]], "lengths": [lengths], "people": [[_flat(b) for b in people]]})

    return run


STATE = "block long, island int, lengths array<int>, people array<array<int>>"


def _migrated(state: DataFrame, config: PackConfig) -> DataFrame:
    """Every island also gets the best packing of the island before it, beside its own."""
    elite = state.select("block", F.pmod(F.col("island") + 1, F.lit(config.islands)).cast("int").alias("island"), F.slice("people", 1, 1).alias("guest"))
    kept = F.slice("people", 1, config.elites)
    return state.join(elite, ["block", "island"]).select("block", "island", "lengths", F.concat(kept, "guest").alias("people"))


def _placer(config: PackConfig, level: int):
    def run(key: tuple, pieces: pd.DataFrame, best: pd.DataFrame) -> pd.DataFrame:
        pieces = pieces.sort_values(["length", "doc_id", "piece"]).reset_index(drop=True)
        bins = _bins(best["packed"].iloc[0]) if len(best) else []
        sizes = np.array([len(b) for b in bins], np.int64)
        length = np.array([n for b in bins for n in b], np.int64)
        number = np.repeat(np.arange(len(bins)), sizes)
        through = np.cumsum(length)
        fill = np.array([sum(b) for b in bins], np.int64)
        offset = through - length - np.repeat(np.cumsum(fill) - fill, sizes)
        # Pieces of one length, one after the other, take that length's places.
        order = np.lexsort((offset, number, length))
        if not np.array_equal(length[order], pieces["length"].to_numpy()):
            raise ValueError("a packing doesn't hold its block's pieces")
        # Room for 2^30 bins a block, 2^28 blocks a level and four levels below the sign.
        sequence = (level << 58) + int(key[0]) * (1 << 30) + number[order]
        return pieces.assign(sequence_id=sequence, offset=offset[order], fill=fill[number[order]])[PLACED_NAMES]

    return run


PLACED_NAMES = ["doc_id", "piece", "start", "length", "ids_crc32", "row", "sequence_id", "offset", "fill"]
PLACED = "doc_id long, piece int, start long, length long, ids_crc32 long, row long, sequence_id long, offset long, fill long"
RESULT = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]


def _solved(pieces: DataFrame, deal: Column, blocks: int, config: PackConfig, work: Scratch, level: int) -> DataFrame:
    """Saved places of saved pieces, which are dealt to ``blocks`` by ``deal``; places they had before (``sequence_id``) are in the first population."""
    dealt = pieces.withColumn("block", F.pmod(deal, F.lit(blocks)))
    lengths = F.sort_array(F.collect_list(F.col("length").cast("int"))).alias("lengths")
    nobody = F.array().cast("array<array<int>>")
    if level:
        # Old bins in order, a 0 after each.
        members = F.sort_array(F.collect_list(F.struct("sequence_id", "offset", F.col("length").cast("int").alias("n"))))
        closes = lambda i: (i + 1 == F.size("members")) | (F.element_at("members", F.least(i + 2, F.size("members")))["sequence_id"] != F.element_at("members", i + 1)["sequence_id"])
        flat = F.flatten(F.transform("members", lambda m, i: F.when(closes(i), F.array(m["n"], F.lit(0))).otherwise(F.array(m["n"]))))
        groups = dealt.groupBy("block").agg(lengths, members.alias("members")).select("block", "lengths", F.array(flat).alias("people"))
    else:
        groups = dealt.groupBy("block").agg(lengths).select("block", "lengths", nobody.alias("people"))
    state = groups.select("block", F.explode(F.sequence(F.lit(0), F.lit(config.islands - 1))).alias("island"), "lengths", "people")
    # Small in bytes, long in work: the number of tasks is given, so that they aren't joined for their size.
    tasks = max(1, min(blocks * config.islands, 4 * pieces.sparkSession.sparkContext.defaultParallelism, 20_000))
    for epoch in range(config.epochs):
        if epoch:
            state = _migrated(state, config)
        state = work.save(state.repartition(tasks, "block", "island").groupBy("block", "island").applyInPandas(_epoch(config, epoch), STATE), f"epoch{level}-{epoch}")
    best = F.struct(F.size(F.filter(F.element_at("people", 1), lambda x: x == 0)).alias("bins"), "island", F.element_at("people", 1).alias("packed"))
    chosen = state.groupBy("block").agg(F.min(best).alias("best")).select("block", F.col("best.packed").alias("packed"))
    own = dealt.select("block", *PLACED_NAMES[:6])
    out = work.save(own.groupBy("block").cogroup(chosen.groupBy("block")).applyInPandas(_placer(config, level), PLACED), f"placed{level}")
    work.drop(*[f"epoch{level}-{e}" for e in range(config.epochs)])
    return out


def packed(docs: DataFrame, config: PackConfig = PackConfig(), tokenizer: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every piece with its sequence and its offset there."""
    work = Scratch(docs.sparkSession, "packing")
    numbered = token_pieces(docs, config.capacity, tokenizer, id_col, text_col).withColumn("row", F.monotonically_increasing_id())
    pieces = work.save(numbered, "pieces")
    whole = pieces.where(F.col("length") == config.capacity).select(*RESULT[:5], (-1 - F.col("row")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    open_ = pieces.where(F.col("length") < config.capacity)
    n = open_.count()
    blocks = max(1, -(-n // config.block_pieces))
    now = _solved(open_, F.xxhash64("row"), blocks, config, work, 0)
    out = [whole]
    for level in range(1, config.regroupings + 1):
        if blocks == 1:
            break
        loose = F.col("fill") < config.loose * config.capacity
        n = now.where(loose).count()
        blocks = max(1, -(-n // config.block_pieces))
        out.append(now.where(~loose).select(*RESULT))
        # Bins stay whole: they are in the new problem's first population.
        now = _solved(now.where(loose), F.xxhash64("sequence_id"), blocks, config, work, level)
    for part in [*out[1:], now.select(*RESULT)]:
        whole = whole.unionByName(part)
    return whole
