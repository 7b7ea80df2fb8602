"""Variable-capacity best-fit packing of documents into sequences of permitted lengths.

Only how many pieces there are of each length matters to the plan, so best-fit decreasing runs on that histogram: a
few thousand counts at any size of the corpus. Bins that look alike are one range of numbers, and a placement says
which ranks of a length go to which range. Several ways of opening bins are planned and the cheapest is taken, after
every bin has shrunk to the smallest permitted length that holds its contents. Pieces then find their bins by rank.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Table, numbered, text_or_empty

SIZES = (512, 1024, 2048, 4096)
#: Rank blocks of a usual length, and of a length that holds at least one in HOT_SHARE pieces.
BLOCKS, HOT_BLOCKS, HOT_SHARE = 16, 1024, 20


def sequence_cost(size: int) -> float:
    """Default cost of a sequence: linear work, a quadratic share for attention, and a fixed part."""
    return size + size * size / 16384 + 32


@dataclass
class Plan:
    """Placements (length, first rank, ranks, first bin, items per bin, offset in the bin) and ranges of equal bins."""

    placements: list[tuple[int, int, int, int, int, int]] = field(default_factory=list)
    bins: list[tuple[int, int, int, int]] = field(default_factory=list)
    cost: float = 0.0


class _Packer:
    def __init__(self, sizes: tuple[int, ...], opens: Callable[[int, int], int]):
        self.sizes, self.opens = sizes, opens
        self.rooms: list[int] = []
        self.by_room: dict[int, list[tuple[int, int, int]]] = {}
        self.next_bin = 0
        self.plan = Plan()

    def _add(self, first: int, count: int, used: int, room: int) -> None:
        if not count:
            return
        if room not in self.by_room:
            insort(self.rooms, room)
            self.by_room[room] = []
        self.by_room[room].append((first, count, used))

    def _fill(self, length: int, rank: int, left: int, first: int, count: int, used: int, room: int) -> int:
        """Puts as many items as fit, up to `left`, in bins that look alike; the number placed."""
        each = room // length
        whole = min(count, left // each)
        placed = whole * each
        if whole:
            self.plan.placements.append((length, rank, placed, first, each, used))
            self._add(first, whole, used + each * length, room - each * length)
        rest = min(left - placed, each) if whole < count else 0
        if rest:
            self.plan.placements.append((length, rank + placed, rest, first + whole, rest, used))
            self._add(first + whole, 1, used + rest * length, room - rest * length)
        done = whole + (rest > 0)
        self._add(first + done, count - done, used, room)
        return placed + rest

    def pack(self, length: int, count: int) -> None:
        rank = 0
        while rank < count:
            at = bisect_left(self.rooms, length)
            if at < len(self.rooms):
                room = self.rooms[at]
                held = self.by_room[room]
                first, bins, used = held.pop()
                if not held:
                    del self.by_room[room]
                    self.rooms.pop(at)
                rank += self._fill(length, rank, count - rank, first, bins, used, room)
            else:
                size = self.opens(length, count - rank)
                bins = -(-(count - rank) // (size // length))
                first, self.next_bin = self.next_bin, self.next_bin + bins
                rank += self._fill(length, rank, count - rank, first, bins, 0, size)

    def finish(self, cost: Callable[[int], float]) -> Plan:
        for held in self.by_room.values():
            for first, count, used in held:
                size = next(s for s in self.sizes if s >= used)
                self.plan.bins.append((first, count, used, size))
                self.plan.cost += count * cost(size)
        self.plan.bins.sort()
        return self.plan


def best_plan(counts: dict[int, int], sizes: tuple[int, ...] = SIZES, cost: Callable[[int], float] = sequence_cost) -> Plan:
    """The cheapest of several best-fit decreasing plans for `counts` pieces by length (1 to the largest size)."""
    sizes = tuple(sorted(sizes))

    def at_least(floor: int) -> Callable[[int, int], int]:
        return lambda length, left: next(s for s in sizes if s >= max(length, floor))

    def cheapest(length: int, left: int) -> int:
        fit = [s for s in sizes if s >= length]
        return min(fit, key=lambda s: (cost(s) / (s // length * length), s))

    plans = []
    for opens in [*map(at_least, sizes), cheapest]:
        packer = _Packer(sizes, opens)
        for length in sorted(counts, reverse=True):
            packer.pack(length, counts[length])
        plans.append(packer.finish(cost))
    return min(plans, key=lambda p: p.cost)


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def pack_documents(
    docs: DataFrame, key: str = "doc_id", length: Column | None = None, sizes: tuple[int, ...] = SIZES, cost: Callable[[int], float] = sequence_cost
) -> DataFrame:
    """doc_id, piece, first_token, n_tokens, bin_id, bin_offset, bin_size, bin_used for each piece of each row of docs.

    `length` is the number of tokens of a row, by default the words of its text. Documents longer than the largest size
    are cut into pieces of that size and a rest. A document without tokens (null or empty text) is one piece of none, in
    no bin. Repeated rows are packed as often as they come. bin ids are gapless from 0. Other columns are not read.
    """
    top = max(sizes)
    n = (word_count(text_or_empty()) if length is None else F.coalesce(length, F.lit(0))).cast("long")
    # written, for the histogram and the placement both read it: texts are read and counted once
    rows = Table(docs.select(F.col(key).alias("doc_id"), n.alias("n")).groupBy("doc_id", "n").agg(F.count(F.lit(1)).alias("_copies")), "lengths").df
    last = F.greatest(F.lit(0), F.ceil(F.col("n") / top).cast("long") - 1)
    cut = rows.select("doc_id", "n", "_copies", F.explode(F.sequence(F.lit(0).cast("long"), last)).alias("piece"))
    pieces = cut.select("doc_id", "piece", (F.col("piece") * top).alias("first_token"), F.least(F.lit(top).cast("long"), F.col("n") - F.col("piece") * top).alias("n_tokens"), "_copies")
    counts = {r.n_tokens: r.n for r in pieces.filter("n_tokens > 0").groupBy("n_tokens").agg(F.sum("_copies").alias("n")).collect()}
    plan = best_plan(counts, sizes, cost)
    total = max(1, sum(counts.values()))
    hot = [k for k, v in counts.items() if v * HOT_SHARE >= total]
    blocks = F.when(F.col("n_tokens").isin(hot), HOT_BLOCKS).otherwise(BLOCKS) if hot else F.lit(BLOCKS)
    ranked = numbered(pieces, ["n_tokens"], F.pmod(F.xxhash64("doc_id", "piece"), blocks), ["doc_id", "piece"], "_rank", weight="_copies")
    single = ranked.select("doc_id", "piece", "first_token", "n_tokens", F.explode(F.sequence(F.col("_rank"), F.col("_rank") + F.col("_copies") - 1)).alias("rank"))
    return _placed(single, plan)


def _placed(pieces: DataFrame, plan: Plan) -> DataFrame:
    moves = np.array(sorted(plan.placements), dtype=np.int64).reshape(-1, 6)
    bins = np.array(plan.bins, dtype=np.int64).reshape(-1, 4)
    shared = pieces.sparkSession.sparkContext.broadcast((moves, bins))
    schema = f"doc_id {pieces.schema['doc_id'].dataType.simpleString()}, piece long, first_token long, n_tokens long, bin_id long, bin_offset long, bin_size long, bin_used long"

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        moves, bins = shared.value
        # a placement's place in the order of (length, first rank), through one number
        shift = np.int64(1 << 44)
        starts = moves[:, 0] * shift + moves[:, 1]
        for batch in batches:
            n, rank = batch.column("n_tokens").to_numpy(), batch.column("rank").to_numpy()
            full = n > 0
            out = [np.zeros(len(n), dtype=np.int64) for _ in range(4)]
            if full.any():
                m = moves[np.searchsorted(starts, n[full] * shift + rank[full], side="right") - 1]
                at = rank[full] - m[:, 1]
                number = m[:, 3] + at // m[:, 4]
                b = bins[np.searchsorted(bins[:, 0], number, side="right") - 1]
                for column, value in zip(out, (number, m[:, 5] + at % m[:, 4] * n[full], b[:, 3], b[:, 2]), strict=True):
                    column[full] = value
            cells = [pa.array(x, mask=~full) for x in out]
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in ("doc_id", "piece", "first_token", "n_tokens")] + cells, [c.split()[0] for c in schema.split(", ")])

    return pieces.mapInArrow(place, schema)
