"""Mixing sources to target weights by a Pfair schedule.

Time runs in slots; a slot emits one block of documents of one source. Ideally every source flows at a rate in
proportion to its weight until its blocks are used up, and the rest then flow faster, so no document is dropped.
A block is released in the slot in which the ideal flow begins it and due by the slot in which the flow ends it; the
released block that is due first goes next. The flow fills every slot exactly, so this keeps every source within
one block of its ideal at any moment of the whole run.
"""

from __future__ import annotations

import heapq
import math
from array import array
from bisect import bisect_right
from collections.abc import Callable, Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free_name, salted_rank

BLOCK = 32


def whole(weights: dict) -> dict:
    """The weights as integers in exactly the same proportions (a float is a fraction of two integers)."""
    exact = {s: Fraction(w) for s, w in weights.items()}
    scale = math.lcm(*(f.denominator for f in exact.values()))
    return {s: int(f * scale) for s, f in exact.items()}


def flow(blocks: dict, weights: dict) -> Callable:
    """The windows of the ideal flow: (source, block) -> (release, deadline), in exact integers.

    A source has v * weight blocks behind it at the virtual time v, or all of its blocks; the slots passed at v are the sum
    over all sources, which between two ends of sources is a straight line.
    """
    by_end = sorted(blocks, key=lambda s: Fraction(blocks[s], weights[s]))
    ends = [Fraction(blocks[s], weights[s]) for s in by_end]
    gone, rate = [0], [sum(weights.values())]  # blocks of the ended sources, weight of the others
    for s in by_end:
        gone.append(gone[-1] + blocks[s])
        rate.append(rate[-1] - weights[s])
    phase = dict.fromkeys(blocks, 0)

    def slots(s, j: int, up: int) -> int:
        """Slots passed when the flow has j blocks of s behind it, rounded down, or up for up = 1; calls come with rising j."""
        k = phase[s]
        if k < len(ends) and ends[k].numerator * weights[s] <= j * ends[k].denominator:
            k = phase[s] = bisect_right(ends, Fraction(j, weights[s]), k)
        return gone[k] + (-(-j * rate[k] // weights[s]) if up else j * rate[k] // weights[s])

    return lambda s, j: (slots(s, j, 0), slots(s, j + 1, 1))


def schedule(blocks: dict, weights: dict | None = None) -> list:
    """Earliest deadline first over the whole run: the source of each slot. Without weights the blocks' numbers are the weights."""
    blocks = {s: n for s, n in blocks.items() if n}
    window = flow(blocks, whole({s: (weights or blocks)[s] for s in blocks})) if blocks else None
    names = sorted(blocks, key=str)
    waiting = [(window(s, 0)[0], i, 0, window(s, 0)[1]) for i, s in enumerate(names)]  # release, source, block, deadline
    heapq.heapify(waiting)
    ready: list = []
    out = []
    for t in range(sum(blocks.values())):
        while waiting and waiting[0][0] <= t:
            _, i, j, due = heapq.heappop(waiting)
            heapq.heappush(ready, (due, i, j))
        _, i, j = heapq.heappop(ready)
        s = names[i]
        out.append(s)
        if j + 1 < blocks[s]:
            release, due = window(s, j + 1)
            heapq.heappush(waiting, (release, i, j + 1, due))
    return out


def places(blocks: dict, weights: dict) -> dict:
    """source -> the slot of each of its blocks."""
    out = {s: array("q") for s in blocks}
    for t, s in enumerate(schedule(blocks, weights)):
        out[s].append(t)
    return {s: np.frombuffer(a, np.int64) if a else np.zeros(0, np.int64) for s, a in out.items()}


def mix(docs: DataFrame, weights: dict | None = None, by: str = "source", order: tuple[str, ...] = ("doc_id",), block: int = BLOCK, period: int | None = None, tempering: float = 0.5) -> DataFrame:
    """docs + mix_slot (long, one block each) and mix_place (long, place in the block): the order of the mixture.

    weights: source -> target weight; sources that it lacks, and all where it is None, weigh
    (documents ** tempering). A null source is a source of its own. Repeated rows, and rows of equal order columns, keep
    places of their own; texts are not read, whatever their length; an empty table stays empty. The two columns are the
    last; a column of docs that has such a name, in any case, stays, and ours gets underscores before it. The
    counts per source go to the driver: one row a source. The schedule of all blocks is made there and sent with the
    tasks: 8 bytes a block. period has no effect, as nothing repeats; calls may still name it.
    """
    counts = {r["s"]: r["n"] for r in docs.groupBy(F.col(f"`{by}`").alias("s")).agg(F.count(F.lit(1)).alias("n")).collect()}
    aims = {s: (weights or {}).get(s, n**tempering) for s, n in counts.items()}
    if any(w <= 0 for w in aims.values()):
        raise ValueError("target weights must be positive")
    slots = places({s: -(-n // block) for s, n in counts.items()}, aims)
    ranked = salted_rank(docs, [by], [*order], free_name(docs, "rank"))
    own = [free_name(docs, c) for c in ("mix_slot", "mix_place")]
    names, at = [*docs.columns, *own], docs.columns.index(by)
    schema = docs.withColumns({c: F.lit(0).cast("long") for c in own}).schema

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            source, rank = np.array(batch.column(at).to_pylist(), object), batch.column(len(names) - 2).to_numpy()
            slot = np.zeros(len(rank), np.int64)
            for s in set(source.tolist()):
                mine = np.flatnonzero(source == s) if s is not None else np.array([i for i, x in enumerate(source) if x is None])
                slot[mine] = slots[s][rank[mine] // block]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(names) - 2)), pa.array(slot), pa.array(rank % block)], names)

    return ranked.mapInArrow(put, schema)


def in_order(mixed: DataFrame) -> DataFrame:
    """The mixture laid out: range-partitioned and sorted by slot, without the schedule's two columns, which are the last."""
    slot, place = mixed.columns[-2:]
    return mixed.repartitionByRange(slot).sortWithinPartitions(slot, place).drop(slot, place)
