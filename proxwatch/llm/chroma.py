"""Chroma fingerprints of audio columns and their alignment.

A recording becomes frames of energy per pitch class; box filters over time and pitch, read off an
integral image, are compared with thresholds and packed into one integer per frame. Two
recordings are aligned by a histogram of the offsets at which their integers agree, and judged by
the share of differing bits over the overlap at every such offset.
"""

from __future__ import annotations

import io
import math
import wave
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import salts, settle

RATE, FRAME, HOP = 4000, 512, 128
LOWEST, HIGHEST = 110.0, 1760.0  # Hz
SPAN = 16  # frames that the widest filter sees
MAX_ERROR = 0.2  # share of differing bits
LEAST_FRAMES = 32  # of overlap
STEP = 16  # frames of all candidates that are compared at once
CANDIDATES = 1 << 18  # offsets that are judged at once
BLOCK = 256  # queries that meet a chunk of recordings at once


def filters() -> list[tuple[np.ndarray, float]]:
    """16 box filters: (frames x pitch) rectangles with signs as rows (t0, t1, p0, p1, sign), and a threshold each.

    Made by rule: shapes cycle through level, time difference, pitch difference, checker and two
    three-part forms, while widths double and pitch bands move round.
    """
    out = []
    for n in range(16):
        t, p, h = (4, 8, 16, 8)[n % 4], (n * 5) % 8, 2 + 2 * (n % 2)
        low, high = p, min(12, p + h)
        mid_t, mid_p = t // 2, (low + high) // 2
        shape = (
            [(0, mid_t, low, high, 1), (mid_t, t, low, high, -1)],
            [(0, t, low, mid_p, 1), (0, t, mid_p, high, -1)],
            [(0, mid_t, low, mid_p, 1), (mid_t, t, mid_p, high, 1), (0, mid_t, mid_p, high, -1), (mid_t, t, low, mid_p, -1)],
            [(0, t, low, high, 1), (0, t, (low + 6) % 12 // 2, (low + 6) % 12 // 2 + high - low, -1)],
            [(t // 4, 3 * t // 4, low, high, 1), (0, t // 4, low, high, -1), (3 * t // 4, t, low, high, -1)],
        )[n % 5]
        out.append((np.array(shape), 0.15))
    return out


FILTERS = filters()


def chroma(samples: np.ndarray, rate: int = RATE) -> np.ndarray:
    """Energy per pitch class and frame, each frame of unit length; shorter recordings have no frames."""
    if len(samples) < FRAME:
        return np.zeros((0, 12))
    frames = np.lib.stride_tricks.sliding_window_view(samples, FRAME)[::HOP]
    power = np.abs(np.fft.rfft(frames * np.hanning(FRAME), axis=1)) ** 2
    hz = np.fft.rfftfreq(FRAME, 1 / rate)
    use = (hz >= LOWEST) & (hz <= min(HIGHEST, rate / 2))
    pitch = np.round(12 * np.log2(hz[use] / 440.0)).astype(int) % 12
    fold = np.zeros((use.sum(), 12))
    fold[np.arange(use.sum()), pitch] = 1
    out = power[:, use] @ fold
    return out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-9)


def resample(samples: np.ndarray, rate: int, to: int = RATE, lobes: int = 16, rows: int = 4096) -> np.ndarray:
    """The recording at another rate by windowed sinc filters, one for each phase of an output sample between input samples."""
    if rate == to or not len(samples):
        return samples
    common = math.gcd(rate, to)
    up, down = to // common, rate // common
    wide = max(1.0, rate / to)  # in input samples: cut off at half the lower rate
    half = math.ceil(lobes * wide)
    n = -(-len(samples) * up // down)
    view = np.lib.stride_tricks.sliding_window_view(np.pad(samples, (half, half + down)), 2 * half + 1)
    out = np.zeros(n)
    for phase in range(min(up, n)):
        base, rest = divmod(phase * down, up)
        away = (np.arange(-half, half + 1) - rest / up) / wide
        taps = np.sinc(away) * np.cos(np.clip(away / lobes, -1, 1) * np.pi / 2) ** 2
        taps /= taps.sum()
        mine = view[base::down][: len(out[phase::up])]
        for at in range(0, len(mine), rows):
            out[phase + at * up : phase + (at + rows) * up : up] = mine[at : at + rows] @ taps
    return out


def fingerprint(samples: np.ndarray, rate: int = RATE) -> np.ndarray:
    """One 32-bit integer (two Gray-coded bits a filter) per frame that the widest filter fits; recordings of any rate are brought to RATE first."""
    image = chroma(resample(samples, rate))
    n = len(image) - SPAN + 1
    if n <= 0:
        return np.zeros(0, np.uint32)
    total = np.zeros((len(image) + 1, 13))
    total[1:, 1:] = image.cumsum(0).cumsum(1)
    out = np.zeros(n, np.uint32)
    at = np.arange(n)
    for boxes, limit in FILTERS:
        plus, minus = np.zeros(n), np.zeros(n)
        for t0, t1, p0, p1, sign in boxes:
            box = total[at + t1, p1] - total[at + t0, p1] - total[at + t1, p0] + total[at + t0, p0]
            if sign > 0:
                plus += box
            else:
                minus += box
        ratio = np.log1p(plus) - np.log1p(minus)
        level = (ratio > -limit).astype(np.uint32) + (ratio > 0) + (ratio > limit)
        out = out << np.uint32(2) | (level ^ level >> 1).astype(np.uint32)
    return out


def wav(data: bytes | None) -> tuple[np.ndarray, int]:
    """Mono samples and rate of a 16-bit WAV file; null or empty data has none."""
    if not data:
        return np.zeros(0), RATE
    with wave.open(io.BytesIO(data)) as f:
        raw = np.frombuffer(f.readframes(f.getnframes()), "<i2").astype(float) / 32768
        return raw.reshape(-1, f.getnchannels()).mean(1), f.getframerate()


def melody(values: np.ndarray | None, note: int = 256) -> tuple[np.ndarray, int]:
    """A vector played as one tone a value: how the vectors of a table stand in for recordings."""
    if values is None or not len(values):
        return np.zeros(0), RATE
    v = np.nan_to_num(np.array([0.0 if x is None else x for x in values], float))
    step = np.clip(np.round(v / max(1e-9, np.abs(v).max()) * 12), -12, 12)
    hz = 440.0 * 2 ** (step / 12)
    phase = np.cumsum(np.repeat(hz, note)) / RATE * 2 * np.pi
    return np.sin(phase) + 0.3 * np.sin(2 * phase), RATE


def fingerprints(rows: DataFrame, id_col: str, media_col: str, decode: Callable = wav) -> DataFrame:
    """id, n_frames, print (little-endian 32-bit integers) and its checksum for every row.

    Null, empty or too short media have an empty print. Texts and other columns are not read.
    """
    rows = rows.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{media_col}`").alias("media"))
    kind = rows.schema["id"].dataType.simpleString()

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            prints = []
            for x in batch.column("media"):
                prints.append(fingerprint(*decode(x.as_py())).astype("<u4").tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array([len(p) // 4 for p in prints], pa.int64()), pa.array(prints, pa.binary()), pa.array([zlib.crc32(p) for p in prints], pa.int64())], ["id", "n_frames", "print", "print_crc32"])

    return rows.mapInArrow(work, f"id {kind}, n_frames long, print binary, print_crc32 long")


def bit_error(a: np.ndarray, b: np.ndarray, offset: int) -> tuple[float, int]:
    """Share of differing bits, and frames, where a[i] meets b[i + offset]."""
    lo, hi = max(0, -offset), min(len(a), len(b) - offset)
    if hi - lo <= 0:
        return 1.0, 0
    return float(np.bitwise_count(a[lo:hi] ^ b[lo + offset : hi + offset]).sum() / (32 * (hi - lo))), hi - lo


def errors(queries: np.ndarray, first: np.ndarray, own: np.ndarray, offset: np.ndarray, frames: np.ndarray, max_error: float) -> np.ndarray:
    """Differing bits over the overlap of each candidate; those over the limit are counted only until they pass it.

    queries: all queries' integers, first: where the candidate's overlap starts in them, offset: where it starts in own.
    """
    bits = np.zeros(len(first), np.int64)
    alive = np.flatnonzero(frames > 0)
    at = 0
    while len(alive):
        n = np.minimum(frames[alive] - at, STEP)
        step = np.minimum(np.arange(STEP), (n - 1)[:, None])  # short rests repeat their last frame, which is masked
        differ = np.bitwise_count(queries[(first[alive] + at)[:, None] + step] ^ own[(offset[alive] + at)[:, None] + step])
        bits[alive] += np.where(np.arange(STEP) < n[:, None], differ, 0).sum(1, dtype=np.int64)
        at += STEP
        alive = alive[(bits[alive] <= max_error * 32 * frames[alive]) & (frames[alive] > at)]
    return bits


def align(queries: list[np.ndarray], own: np.ndarray, max_error: float = MAX_ERROR, least: int = LEAST_FRAMES) -> list[tuple[int, int, int, float]]:
    """(query, offset, agreeing frames, bit error) of the queries that the recording aligns with."""
    if not queries or not len(own):
        return []
    key = np.concatenate(queries)
    query = np.repeat(np.arange(len(queries)), [len(q) for q in queries])
    place = np.concatenate([np.arange(len(q)) for q in queries])
    order = np.argsort(key, kind="stable")
    return _align(key[order], query[order], place[order], queries, own, max_error, least)


def _align(key: np.ndarray, query: np.ndarray, place: np.ndarray, queries: list[np.ndarray], own: np.ndarray, max_error: float, least: int) -> list[tuple[int, int, int, float]]:
    lo, hi = np.searchsorted(key, own, "left"), np.searchsorted(key, own, "right")
    n = hi - lo
    if not n.sum():
        return []
    hit = np.repeat(lo - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
    shift = np.repeat(np.arange(len(own)), n) - place[hit] + (1 << 31)
    pair, votes = np.unique(query[hit].astype(np.int64) << 33 | shift, return_counts=True)
    of = pair >> 33
    offset = (pair & ((1 << 33) - 1)) - (1 << 31)
    length = np.array([len(q) for q in queries])
    begin, every = np.cumsum(length) - length, np.concatenate(queries)
    start = np.maximum(0, -offset)
    frames = np.minimum(length[of], len(own) - offset) - start
    fits = np.flatnonzero(frames >= max(1, least))
    best: dict[int, tuple[float, int, int]] = {}
    for x in range(0, len(fits), CANDIDATES):
        i = fits[x : x + CANDIDATES]
        error = errors(every, begin[of[i]] + start[i], own, start[i] + offset[i], frames[i], max_error) / (32 * frames[i])
        for q, o, v, e in zip(*(y[error <= max_error].tolist() for y in (of[i], offset[i], votes[i], error))):
            if q not in best or (e, o) < best[q][:2]:
                best[q] = (e, o, v)
    return [(q, o, v, e) for q, (e, o, v) in sorted(best.items())]


def search(prints: DataFrame, is_query, max_error: float = MAX_ERROR, least: int = LEAST_FRAMES, block: int = BLOCK) -> tuple[DataFrame, DataFrame]:
    """(pairs between classes, membership): queries are held against all recordings, block by block.

    Equal prints are one class, named by its least id; only classes are compared. pairs: query_class,
    class_id, offset, votes, bit_error of the classes that align (a class aligns with itself at offset 0).
    membership: id, n_frames, print_crc32, class_id; empty prints are classes of their own and align with nothing.
    """
    prints = settle(prints.withColumn("h", F.xxhash64("print")).withColumn("asks", is_query(F.col("id"))))
    some = prints.filter("n_frames > 0")
    classes = some.groupBy("n_frames", "print_crc32", "h").agg(F.min("id").alias("class_id"), F.max("asks").alias("asks"))
    classes = settle(classes)
    member = some.join(classes.select("n_frames", "print_crc32", "h", "class_id"), ["n_frames", "print_crc32", "h"]).select("id", "n_frames", "print_crc32", "class_id")
    member = member.union(prints.filter("n_frames = 0").select("id", "n_frames", "print_crc32", F.col("id").alias("class_id")))
    heads = settle(prints.join(classes.select(F.col("class_id").alias("id"), "n_frames", "print_crc32", "h", F.col("asks").alias("class_asks")), ["id", "n_frames", "print_crc32", "h"]).select("id", "print", "class_asks").dropDuplicates(["id"]))
    asking = heads.filter("class_asks")
    n_blocks = max(1, -(-asking.count() // block))
    chunks = salts(prints.sparkSession)
    left = heads.select("id", "print", F.pmod(F.xxhash64("id"), F.lit(chunks)).cast("int").alias("chunk"), F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1))).alias("block"))
    right = asking.select("id", "print", F.pmod(F.xxhash64("id", F.lit(1)), F.lit(n_blocks)).cast("int").alias("block"), F.explode(F.sequence(F.lit(0), F.lit(chunks - 1))).alias("chunk"))

    def meet(rows: pd.DataFrame, wanted: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(rows) and len(wanted):
            queries = [np.frombuffer(p, "<u4") for p in wanted["print"]]
            key = np.concatenate(queries)
            query = np.repeat(np.arange(len(queries)), [len(q) for q in queries])
            place = np.concatenate([np.arange(len(q)) for q in queries])
            order = np.argsort(key, kind="stable")
            key, query, place, ids = key[order], query[order], place[order], wanted["id"].tolist()
            for own_id, p in zip(rows["id"], rows["print"]):
                out += [(ids[q], own_id, o, v, e) for q, o, v, e in _align(key, query, place, queries, np.frombuffer(p, "<u4"), max_error, least)]
        return pd.DataFrame(out, columns=["query_class", "class_id", "offset", "votes", "bit_error"])

    pairs = left.groupBy("chunk", "block").cogroup(right.groupBy("chunk", "block")).applyInPandas(meet, "query_class long, class_id long, offset long, votes long, bit_error double")
    return settle(pairs), member


def search_vectors(rows: DataFrame, id_col: str = "vec_id", media_col: str = "embedding", decode: Callable = melody) -> DataFrame:
    """The query's result: every recording with its class, the number of other query classes that it aligns with and the best of them.

    Best is the least bit error, then the least query and offset. Null, empty or short media have an empty print and align with
    nothing; recordings of any length are taken whole; repeated rows are one class; an empty table gives an empty
    result; other columns are not read, whatever their names.
    """
    prints = fingerprints(rows, id_col, media_col, decode)
    pairs, member = search(prints, lambda c: F.coalesce(c % 100 == 0, F.lit(False)))
    other = pairs.filter("query_class <> class_id")
    best = other.groupBy("class_id").agg(F.count(F.lit(1)).alias("n_links"), F.min(F.struct("bit_error", "query_class", "offset", "votes")).alias("b"))
    found = member.join(best, "class_id", "left")
    return found.select(F.col("id").alias(id_col), "n_frames", "print_crc32", "class_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.col("b.query_class").alias("match_class"), F.col("b.offset").alias("offset"), F.col("b.votes").alias("votes"), F.col("b.bit_error").alias("bit_error"))
