"""Best-fit packing planned on a length histogram.

Documents become pieces of at most ``capacity`` tokens. The plan sees only how many pieces there
are of each length (at most ``capacity`` numbers): best-fit decreasing places whole runs of
equal lengths into ranges of equally filled sequences. Each piece then looks its slot up by its
rank within its length, so neither texts nor pieces meet on the driver.
"""

from __future__ import annotations

import bisect
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import salted_rank, settle
from .tokens import Encoder

CAPACITY = 2048
BYTES = 4  # of an id
ORDER = ("at_part", "at_row")  # a row's part of a table and its number there


@dataclass(frozen=True)
class Run:
    """Pieces of one length with ranks first..last-1: ``per`` of them in each sequence from ``sequence`` on, from ``offset``."""

    length: int
    first: int
    last: int
    sequence: int
    per: int
    offset: int


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[Run]:
    """Best-fit decreasing over counts.

    Open sequences are ranges (first, count) by the room they have left; a sequence's fill is what
    its next piece's offset needs, so ranges of equal room need no record of their contents. A
    length splits at most one range in three, so there are at most 3 * capacity ranges; a range
    takes fewer than 64 different lengths (1 + 2 + ... + 64 > 2048), which bounds the runs whatever
    the number of pieces.
    """
    room: dict[int, list[tuple[int, int]]] = {}
    rooms: list[int] = []
    runs: list[Run] = []
    unused = 0

    def put(left: int, first: int, count: int) -> None:
        if left and count:
            if left not in room:
                room[left] = []
                bisect.insort(rooms, left)
            room[left].append((first, count))

    for length in sorted(histogram, reverse=True):
        if not 0 < length <= capacity:
            raise ValueError(f"a piece of {length} tokens does not fit {capacity}")
        rank, todo = 0, histogram[length]
        while todo:
            at = bisect.bisect_left(rooms, length)
            if at < len(rooms):
                left = rooms[at]
                first, count = room[left].pop()
                if not room[left]:
                    del room[left], rooms[at]
            else:
                left, first, count = capacity, unused, -(-todo // (capacity // length))
                unused += count
            per = left // length
            full = min(count, todo // per)
            if full:
                runs.append(Run(length, rank, rank + full * per, first, per, capacity - left))
                put(left - per * length, first, full)
                rank, todo = rank + full * per, todo - full * per
            if full < count and todo:  # fewer than per are left: they share the next sequence
                runs.append(Run(length, rank, rank + todo, first + full, todo, capacity - left))
                put(left - todo * length, first + full, 1)
                full, rank, todo = full + 1, rank + todo, 0
            put(left, first + full, count - full)
    return runs


_PIECES = "doc_id {kind}, piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", ids: bool = False, carry: tuple[str, ...] = ()) -> DataFrame:
    """Token pieces of every document: its ids and the closing id 0, cut only where longer than capacity.

    A null text is an empty one (a piece of the closing id alone); a null id stays null; repeated rows
    give repeated pieces. ids=True adds the piece's ids; columns to carry go to each of a document's pieces.
    """
    docs = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text_col}`").alias("text"), *carry)
    kind = docs.schema["doc_id"].dataType
    schema = _PIECES.format(kind=kind.simpleString()) + (", ids array<long>" if ids else "") + "".join(f", {c} {docs.schema[c].dataType.simpleString()}" for c in carry)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = Encoder(tokenizer)
        step = BYTES * capacity
        for batch in batches:
            source, piece, start, length, crc, held = [], [], [], [], [], []
            for row, text in enumerate(batch.column(1)):
                whole = encode(text.as_py()) + b"\0" * BYTES
                for at in range(0, len(whole), step):
                    part = whole[at : at + step]
                    source.append(row)
                    piece.append(at // step)
                    start.append(at // BYTES)
                    length.append(len(part) // BYTES)
                    crc.append(zlib.crc32(part))
                    if ids:
                        held.append(np.frombuffer(part, "<u4").astype(np.int64))
            columns = [batch.column(0).take(pa.array(source, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            if ids:
                columns, names = [*columns, pa.array(held, pa.list_(pa.int64()))], [*names, "ids"]
            columns, names = [*columns, *(batch.column(2 + i).take(pa.array(source, pa.int64())) for i in range(len(carry)))], [*names, *carry]
            yield pa.RecordBatch.from_arrays(columns, names)

    return docs.mapInArrow(cut, schema)


def place(cut: DataFrame, capacity: int = CAPACITY, in_order: bool = False) -> DataFrame:
    """Give every piece its sequence_id and offset. cut must be a settled table: it is read twice. in_order: by the columns of ORDER, which go."""
    counts = {r["length"]: r["n"] for r in cut.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # capacity rows at most
    runs = sorted(plan(counts, capacity), key=lambda r: (r.length, r.first))
    table = np.array([[r.length, r.first, r.last, r.sequence, r.per, r.offset] for r in runs], np.int64).reshape(-1, 6)
    ranked = salted_rank(cut, ["length"], [ORDER[1], "piece"], salt=ORDER[0]).drop(*ORDER) if in_order else salted_rank(cut, ["length"], ["doc_id", "piece", "ids_crc32"])
    names = [c for c in cut.columns if not (in_order and c in ORDER)]
    schema = ", ".join(f"{n} {cut.schema[n].dataType.simpleString()}" for n in names) + ", sequence_id long, offset long"

    def look_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = table[:, 0] << 50 | table[:, 1]
        for batch in batches:
            length, rank = (batch.column(c).to_numpy() for c in ("length", "rank"))
            row = table[np.searchsorted(keys, length << 50 | rank, side="right") - 1]
            nth = rank - row[:, 1]
            own = [batch.column(n) for n in names]
            yield pa.RecordBatch.from_arrays([*own, pa.array(row[:, 3] + nth // row[:, 4]), pa.array(row[:, 5] + nth % row[:, 4] * length)], [*names, "sequence_id", "offset"])

    return ranked.mapInArrow(look_up, schema)


def pack(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", in_order: bool = False) -> DataFrame:
    """Pieces of every document with their places.

    Texts of any length are cut into as many pieces as they need; pieces of equal length take their slots in the order of a
    hash, so ties change no sequence's fill; repeated rows are packed each; an empty table gives an empty
    result; other columns are not read, whatever their names. in_order: the order is that of the rows of docs, a table as Spark wrote
    it (file by file, by the number in the file's name) or one made on the driver, so earlier rows stand in earlier sequences among equals.
    """
    if not in_order:
        return place(settle(pieces(docs, tokenizer, capacity, id_col, text_col)), capacity)
    row = F.monotonically_increasing_id()  # a file that is cut has its parts in consecutive order
    part = F.coalesce(F.expr("try_cast(regexp_extract(input_file_name(), 'part-([0-9]+)[^/]*$', 1) AS long)"), F.lit(-1))
    at = part * F.lit(1 << 31) + F.shiftright(row, 33)  # neither has more than 31 bits
    docs = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text_col}`").alias("text"), at.alias(ORDER[0]), row.alias(ORDER[1]))
    return place(settle(pieces(docs, tokenizer, capacity, carry=ORDER)), capacity, True)


def sequences(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY) -> DataFrame:
    """The packed training rows: sequence_id, n_tokens and its ids, pieces in order of offset (capacity ids at most)."""
    placed = place(settle(pieces(docs, tokenizer, capacity, ids=True)), capacity)
    parts = F.sort_array(F.collect_list(F.struct("offset", "doc_id", "piece", "ids")))
    return placed.groupBy("sequence_id").agg(F.sum("length").alias("n_tokens"), parts.alias("parts")).select("sequence_id", "n_tokens", F.flatten("parts.ids").alias("ids"))
