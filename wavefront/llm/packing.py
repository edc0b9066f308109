"""Best-fit packing by linear grouping.

Documents become token counts once (a document's ids plus an end id); whatever is longer
than a sequence is cut so that only its first piece can be short.  Full pieces are
sequences of their own.  The others are packed:

1. *Linear grouping*: large lengths are sorted and dealt into ``GROUPS`` groups of equal
   cardinality, each rounded up to its longest member, which leaves few sizes.
2. *Configurations*: for these sizes and their counts a linear program chooses sequence patterns
   (column generation: simplex prices, a knapsack for the pattern that saves most); its whole
   part is used as it is, the rest is completed from the largest size down.
3. *Substitution*: real documents take the slots of a pattern, the last slot the longest that
   still fits, so that little of what rounding left over stays as room.
4. *Best fit*: small documents go, longest first, to the fullest sequence that holds them.

Items are dealt evenly into shards of about ``SHARD_ITEMS`` rows by a hash that differs for
equal rows, so one shard is a task of bounded memory whatever the corpus holds; a shard
loses a fraction of one sequence.  The token pass is written to the shared folder once.

Defined cases: null text is empty (its only id is the end id); null ids and repeated rows
are packed like others; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import itertools
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, shared

CAPACITY = 1024
END_ID = 2
GROUPS = 48
LP_STEPS = 2000
SMALL = 192
SHARD_ITEMS = 20_000


def pieces(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, vocabulary: str = bpe.RANK_FILE) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): every document's ids, cut into pieces."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shared.claim_worker("packing", bpe.encoder.cache_clear)
        path = bpe.locate(vocabulary)
        for batch in batches:
            owner, piece, start, length, crc = [], [], [], [], []
            for row, text in enumerate(batch.column(1)):
                ids = np.append(bpe.encode(text.as_py() or "", path), np.uint32(end_id)).astype("<u4")
                first = len(ids) % capacity
                cuts = [*([0] if first else []), *range(first, len(ids) + 1, capacity)]
                data = memoryview(ids.tobytes())
                for k, (a, b) in enumerate(zip(cuts, cuts[1:])):
                    owner.append(row)
                    piece.append(k)
                    start.append(a)
                    length.append(b - a)
                    crc.append(zlib.crc32(data[4 * a : 4 * b]))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).take(pa.array(owner, pa.int64())), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc))],
                ["doc_id", "piece", "start", "length", "ids_crc32"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long")


def linear_groups(lengths: np.ndarray, groups: int) -> np.ndarray:
    """Rounded-up length of each item: items sorted down, dealt into groups of equal cardinality."""
    order = np.argsort(-lengths, kind="stable")
    rounded = np.empty_like(lengths)
    for part in np.array_split(order, min(groups, len(order)) or 1):
        if len(part):
            rounded[part] = lengths[part[0]]
    return rounded


def fullest(sizes: np.ndarray, room: int) -> list[int]:
    """As many of ``sizes`` (ascending, repeats allowed) as fill ``room`` best; fewer items win ties."""
    fit = [int(s) for s in sizes[sizes <= room]]
    if not fit:
        return []
    inside = (2 << room) - 1
    sums = [1]  # bit n of sums[k]: k items can add up to n
    while sums[-1] and not sums[-1] >> room & 1:
        longer = 0
        for s in fit:
            longer |= sums[-1] << s
        sums.append(longer & inside)
    best = max(x.bit_length() for x in sums) - 1
    items = next(k for k, x in enumerate(sums) if x.bit_length() - 1 == best)
    chosen = []
    for k in range(items - 1, -1, -1):
        chosen.append(next(s for s in reversed(fit) if s <= best and sums[k] >> (best - s) & 1))
        best -= chosen[-1]
    return chosen


def best_pattern(sizes: np.ndarray, values: np.ndarray, capacity: int) -> tuple[float, np.ndarray]:
    """The pattern (how many of each size) of largest value that fits: a knapsack by the number of items."""
    room = np.arange(capacity + 1)[None, :] - sizes[:, None]
    fits, at = room >= 0, np.maximum(room, 0)
    best, picks = np.zeros(capacity + 1), []
    for _ in range(capacity // int(sizes.min())):
        offers = np.where(fits, best[at] + values[:, None], -1.0)
        pick = offers.argmax(axis=0)
        more = np.maximum(best, offers[pick, np.arange(capacity + 1)])
        picks.append(np.where(more > best, pick, -1))
        best = more
    count, left = np.zeros(len(sizes), np.int64), capacity
    for pick in reversed(picks):
        if pick[left] >= 0:
            count[pick[left]] += 1
            left -= int(sizes[pick[left]])
    return float(best[capacity]), count


def fewest_sequences(sizes: np.ndarray, counts: np.ndarray, capacity: int, steps: int = LP_STEPS) -> list[tuple[np.ndarray, float]]:
    """Patterns and how often to use each (fractions allowed) so that all sizes are served with the fewest sequences.

    A linear program by column generation: the simplex keeps one pattern a size, prices come from its basis and the
    knapsack names the pattern that would save most; it ends when none saves, or after ``steps`` (any basis serves all).
    """
    patterns = np.diag((capacity // sizes).astype(np.int64))
    basis = patterns.astype(float)
    used = counts / np.diag(basis)
    for step in range(steps):
        if step % 32 == 0:
            inverse = np.linalg.inv(basis)
        prices = np.maximum(inverse.sum(axis=0), 0)
        value, pattern = best_pattern(sizes, prices, capacity)
        if value <= 1 + 1e-7:
            break
        change = inverse @ pattern
        grows = change > 1e-9
        ratio = np.where(grows, used / np.where(grows, change, 1), np.inf)
        out = int(ratio.argmin())
        much = max(0.0, float(ratio[out]))
        used = used - much * change
        used[out] = much
        patterns[:, out] = pattern
        basis[:, out] = pattern
        row = inverse[out] / change[out]
        inverse = inverse - np.outer(change, row)
        inverse[out] = row
    return [(patterns[:, k], float(max(0.0, used[k]))) for k in np.argsort(-used, kind="stable")]


def configurations(sizes: np.ndarray, counts: np.ndarray, capacity: int) -> list[tuple[list[int], int]]:
    """Patterns of sizes and how often each is used; together they use every count once.

    The whole part of the linear program's answer first; what that leaves, from the largest size down, each time the
    fullest completion.
    """
    left = {int(s): int(c) for s, c in zip(sizes, counts)}
    out = []
    for pattern, often in fewest_sequences(np.asarray(sizes), np.asarray(counts), capacity):
        need = {int(s): int(n) for s, n in zip(sizes, pattern) if n}
        times = min([int(often + 1e-6), *(left[s] // n for s, n in need.items())])
        if times > 0:
            out.append(([s for s, n in need.items() for _ in range(n)], times))
            for s, n in need.items():
                left[s] -= n * times
    left = {s: n for s, n in left.items() if n}
    while left:
        largest = max(left)
        pattern = [largest, *fullest(np.array(sorted(left)), capacity - largest)]
        need = {s: pattern.count(s) for s in pattern}
        times = min(left[s] // n for s, n in need.items())
        if not times:  # too few of a size for its repeats: take what there is, once
            pattern, need = _affordable(pattern, left, capacity)
            times = 1
        out.append((pattern, times))
        for s, n in need.items():
            left[s] -= n * times
            if not left[s]:
                del left[s]
    return out


def _affordable(pattern: list[int], left: dict[int, int], capacity: int) -> tuple[list[int], dict[int, int]]:
    """What the counts allow of ``pattern``; other sizes take the freed room until none fits."""
    kept: list[int] = []
    while pattern:
        for s in pattern:
            if kept.count(s) < left[s]:
                kept.append(s)
        pattern = fullest(np.array([s for s in sorted(left) if kept.count(s) < left[s]], np.int64), capacity - sum(kept))
    return kept, {s: kept.count(s) for s in kept}


class Stock:
    """Items by length; ``take(most)`` gives one of the longest that is no longer than ``most``."""

    def __init__(self, lengths: np.ndarray, items: np.ndarray):
        self.shelves: dict[int, list[int]] = {}
        for i in items:
            self.shelves.setdefault(int(lengths[i]), []).append(int(i))
        self.held = sum(1 << size for size in self.shelves)

    def take(self, most: int) -> tuple[int, int] | None:
        size = (self.held & ((2 << most) - 1)).bit_length() - 1
        if size < 0:
            return None
        item = self.shelves[size].pop()
        if not self.shelves[size]:
            self.held &= ~(1 << size)
        return item, size


def substituted(patterns: list[tuple[list[int], int]], stock: Stock, capacity: int) -> list[list[int]]:
    """Sequences of real items: each slot but the last takes the longest item its size allows, the last the longest that fits, and so on while one fits."""
    bins = []
    plan = itertools.chain((slots for pattern, times in patterns for slots in itertools.repeat(sorted(pattern, reverse=True), times)), itertools.repeat([]))
    while stock.held:
        slots, items, room = next(plan), [], capacity
        for most in itertools.chain(slots[:-1], itertools.repeat(capacity)):
            got = stock.take(min(most, room))
            if got is None:
                if most < room:
                    continue  # nothing so short is left for this slot
                break
            items.append(got[0])
            room -= got[1]
        bins.append(items)
    return bins


def pack_lengths(lengths: np.ndarray, capacity: int = CAPACITY, groups: int = GROUPS, small: int = SMALL) -> tuple[np.ndarray, np.ndarray]:
    """(sequence, offset) of each length; sequences are numbered from 0 and filled without gaps."""
    lengths = np.asarray(lengths, np.int64)
    bins: list[list[int]] = []
    large = np.flatnonzero(lengths > small)
    if len(large):
        sizes, counts = np.unique(linear_groups(lengths[large], groups), return_counts=True)
        bins = substituted(configurations(sizes, counts, capacity), Stock(lengths, large), capacity)
    by_room: dict[int, list[int]] = {}
    for b, items in enumerate(bins):
        by_room.setdefault(capacity - int(lengths[items].sum()), []).append(b)
    open_rooms = 0
    for room in by_room:
        open_rooms |= 1 << room
    for i in sorted(np.flatnonzero(lengths <= small), key=lambda i: -lengths[i]):
        size = int(lengths[i])
        roomy = open_rooms >> size
        if roomy:
            room = size + (roomy & -roomy).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                open_rooms &= ~(1 << room)
        else:
            room, b = capacity, len(bins)
            bins.append([])
        bins[b].append(int(i))
        by_room.setdefault(room - size, []).append(b)
        open_rooms |= 1 << (room - size)
    sequence, offset = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    for b, items in enumerate(bins):
        at = 0
        for i in items:
            sequence[i], offset[i] = b, at
            at += int(lengths[i])
    return sequence, offset


def pack(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, groups: int = GROUPS, small: int = SMALL, shard_items: int = SHARD_ITEMS, vocabulary: str = bpe.RANK_FILE) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) for every piece of every document."""
    shared.modest_batches(docs.sparkSession)
    cut = shared.durable(pieces(docs, capacity, end_id, vocabulary), "pieces").withColumn("uid", F.monotonically_increasing_id())
    short = cut.where(F.col("length") < capacity)
    shards = max(1, -(-short.count() // shard_items))
    plain = cut.where(F.col("length") >= capacity).select("doc_id", "piece", "start", "length", "ids_crc32", (-F.col("uid") - 1).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def one_shard(table: pa.Table) -> pa.Table:
        sequence, offset = pack_lengths(table.column("length").to_numpy(), capacity, groups, small)
        base = table.column("shard")[0].as_py() << 32
        kept = table.select(["doc_id", "piece", "start", "length", "ids_crc32"])
        return kept.append_column("sequence_id", pa.array(sequence + base)).append_column("offset", pa.array(offset))

    packed = (
        short.withColumn("shard", F.pmod(F.xxhash64("uid"), F.lit(shards)))
        .drop("uid")
        .groupBy("shard")
        .applyInArrow(one_shard, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
    )
    return plain.unionByName(packed)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(shared.table(spark, sf_dir, "documents"))
