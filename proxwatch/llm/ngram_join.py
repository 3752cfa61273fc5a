"""Exact Jaccard join of shingle sets by PartEnum signatures, up to connected components.

Sets of sizes up to ``hi`` with Jaccard >= p/100 differ in at most k = 2 hi (100-p) / (100+p) features. The
feature domain is hashed into partitions, and subsets of partitions are enumerated so that
two sets within k differences must agree on one of them: sets that share no signature
cannot link. Sets are taken in bands of about equal size; a set signs in its own band and in those
that its larger partners can be in.

Copies collapse first (one class per distinct set). In a signature's group every class is held
against the group's first only, the links so found are closed to components, and then just
pairs that share a signature and lie in different components are left: blocks of them are compared by
parity bitmaps of their features, which bound the difference from below, and the survivors by their texts.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, discard, identified, settle
from .shingles import U, Words, mix, shingle_set

GROWTH = 1.5  # of band sizes
BLOCK = 500  # classes of a group that are compared at once
COSTLY = 12  # weight of strangers' chance meetings against signatures


@dataclass(frozen=True)
class Band:
    """Sizes lo..hi, at most k differences: n1 first-level partitions of n2 parts, n2 - k2 of which must agree.

    At most k // (k2 + 1) first-level partitions have more than k2 differences, so of the
    n1 = k // (k2 + 1) + 1 + 2 spare at least 1 + 2 spare have an agreeing subset. Each set leaves out its
    ``spare`` poorest ones (nearly empty subsets would join strangers); one that both sign is left.
    """

    lo: int
    hi: int
    k: int
    n1: int
    n2: int
    k2: int
    spare: int

    @property
    def parts(self) -> int:
        return self.n1 * self.n2

    @property
    def bits(self) -> int:
        """Of a parity bitmap: about one a feature."""
        return 64 * max(2, -(-self.hi // 64))

    @property
    def subsets(self) -> np.ndarray:
        return np.array(list(itertools.combinations(range(self.n2), self.n2 - self.k2)), np.int64)


#: Second-level differences and parts to choose from.
SHAPES = ((0, 1), (1, 3), (1, 4), (2, 4), (2, 5), (3, 5))


_bands: dict[int, tuple[Band, ...]] = {}  # a plain table, so that functions that read it travel by value


def bands(percent: int) -> tuple[Band, ...]:
    """The bands of all sizes; each takes the shape with the fewest signatures, weighed by how often strangers would share one."""
    if percent in _bands:
        return _bands[percent]
    out, lo = [], 1
    while lo < 1 << 31:
        hi = max(lo, math.ceil(lo * GROWTH) - 1)
        k = 2 * hi * (100 - percent) // (100 + percent)
        size, options = (lo + hi) / 2, []
        for k2, n2 in SHAPES:
            n1, ways = k // (k2 + 1) + 1, math.comb(n2, k2)
            features = size / n1 * (n2 - k2) / n2
            poor = n1 * ways * math.exp(-features)
            spare = math.ceil(poor + 2 * math.sqrt(poor)) if n1 >= 8 and features > 2.5 else 0
            options.append((n1 * ways * (1 + COSTLY * math.exp(-features / 1.5)), n1 + 2 * spare, n2, k2, spare))
        out.append(Band(lo, hi, k, *min(options)[1:]))
        lo = hi + 1
    _bands[percent] = tuple(out)
    return _bands[percent]


def partition_vector(shingles: np.ndarray, b: int, band: Band) -> tuple[np.ndarray, np.ndarray]:
    """Hash sum and count of a set's features in each part of the band."""
    n = band.parts
    spread = mix(shingles ^ U(0x5851F42D4C957F2D * (b + 1) & 0xFFFFFFFFFFFFFFFF))
    part = ((spread >> U(32)) * U(n) >> U(32)).astype(np.int64)
    order = np.argsort(part, kind="stable")
    total = np.concatenate([np.zeros(1, U), np.cumsum(mix(shingles + U(b))[order], dtype=U)])
    count = np.bincount(part, minlength=n)
    ends = np.cumsum(count)
    return total[ends] - total[ends - count], count


def signatures(sums: np.ndarray, count: np.ndarray, b: int, band: Band) -> np.ndarray:
    """The band's number is the lowest six bits of each signature."""
    if band.n2 == 1:  # each partition is its own and only subset
        own, poorest, n = sums[:, None], count, 1
    else:
        subsets = band.subsets
        own = sums.reshape(band.n1, band.n2)[:, subsets].sum(2, dtype=U)
        poorest, n = count.reshape(band.n1, band.n2)[:, subsets].sum(2).min(1), len(subsets)
    chosen = np.argsort(poorest, kind="stable")[band.spare :] if band.spare else np.arange(band.n1)
    at = (chosen[:, None] * n + np.arange(n)).astype(U).ravel()
    return (mix(own[chosen].ravel() + mix(at + U(b << 32))) & ~U(63) | U(b)).view(np.int64)


def parity(shingles: np.ndarray, b: int, band: Band) -> bytes:
    """A bit is set where an odd number of features fall on it: two sets differ in at least as many features as bits."""
    at = (mix(shingles ^ U(0x2545F4914F6CDD1D * (b + 1) & 0xFFFFFFFFFFFFFFFF)) >> U(32)) * U(band.bits) >> U(32)
    return np.packbits(np.bincount(at.astype(np.int64), minlength=band.bits).astype(np.uint8) & 1).tobytes()


_own: dict[tuple[int, int], list[int]] = {}


def _own_bands(size: int, percent: int) -> list[int]:
    if (size, percent) not in _own:
        all_bands = bands(percent)
        at = next(i for i, x in enumerate(all_bands) if size <= x.hi)
        _own[size, percent] = [i for i in range(at, len(all_bands)) if all_bands[i].lo <= size * 100 // percent and all_bands[i].k]
    return _own[size, percent]


def set_keys(rows: DataFrame, width: int) -> DataFrame:
    """row, n_shingles and set key (k1, k2) of every text."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Words()
        for batch in batches:
            n, k1, k2 = [], [], []
            for text in batch.column("text"):
                s = shingle_set(text.as_py(), width, known)
                n.append(len(s))
                k1.append(int(mix(s + U(11)).sum(dtype=U).view(np.int64)))
                k2.append(int(mix(s ^ U(0x2545F4914F6CDD1D)).sum(dtype=U).view(np.int64)))
            yield pa.RecordBatch.from_arrays([batch.column("row"), *(pa.array(x, pa.int64()) for x in (n, k1, k2))], ["row", "n_shingles", "k1", "k2"])

    return rows.select("row", "text").mapInArrow(work, "row long, n_shingles long, k1 long, k2 long")


def sign(texts: DataFrame, width: int, percent: int) -> DataFrame:
    """(sign, node): every signature of every class's text, a row each."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Words()
        for batch in batches:
            signs, nodes, held = [], [], 0
            for node, text in zip(batch.column("node").to_pylist(), batch.column("text")):
                s = shingle_set(text.as_py(), width, known)
                for b in _own_bands(len(s), percent):
                    own = signatures(*partition_vector(s, b, bands(percent)[b]), b, bands(percent)[b])
                    signs.append(own)
                    nodes.append(np.full(len(own), node, np.int64))
                    held += len(own)
                if held > 200_000:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in (signs, nodes)], ["sign", "node"])
                    signs, nodes, held = [], [], 0
            if held:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in (signs, nodes)], ["sign", "node"])

    return texts.select("node", "text").mapInArrow(work, "sign long, node long")


def _shared(signs: DataFrame) -> DataFrame:
    """(sign, node, hub): the signatures that several classes have, each class with the least of them. One shuffle; a task holds no group, just the row before."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, hub, told = None, None, False  # of the row before: its signature, the first class of that, and whether that class's row is out
        for batch in batches:
            if not batch.num_rows:
                continue
            sign, node = (batch.column(c).to_numpy() for c in ("sign", "node"))
            new = np.append(sign[0] != last if last is not None else True, sign[1:] != sign[:-1])
            starts = np.flatnonzero(new)
            of = np.cumsum(new) - 1  # -1: the group of the batch before goes on
            hubs = np.where(of >= 0, node[starts[of]] if len(starts) else 0, hub if hub is not None else 0)
            own = ~new | np.append(~new[1:], False)  # not the first, or followed by another
            out = [sign[own], node[own], hubs[own]]
            if not new[0] and not told:
                out = [np.append(x, y) for x, y in zip(([last], [hub], [hub]), out)]
            told = bool(own[-1])
            last, hub = sign[-1], hubs[-1]
            yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64)) for x in out], ["sign", "node", "hub"])

    return signs.repartition("sign").sortWithinPartitions("sign", "node").mapInArrow(work, "sign long, node long, hub long")


def _texts(heads: DataFrame, nodes: DataFrame) -> DataFrame:
    """node and text of the nodes needed only, settled: fewer texts are dealt than by a join with all."""
    return settle(heads.join(nodes.distinct(), "node", "left_semi"))


def vectors(texts: DataFrame, width: int, percent: int) -> DataFrame:
    """(node, n_shingles, band, vec): the parity bitmap of a class's text in each band that it signs in."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Words()
        for batch in batches:
            rows = []
            for node, text in zip(batch.column("node").to_pylist(), batch.column("text")):
                s = shingle_set(text.as_py(), width, known)
                rows += [(node, len(s), b, parity(s, b, bands(percent)[b])) for b in _own_bands(len(s), percent)]
            cols = list(zip(*rows)) or [[], [], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.binary()))], ["node", "n_shingles", "band", "vec"])

    return texts.select("node", "text").mapInArrow(work, "node long, n_shingles long, band int, vec binary")


def _verified(pairs: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """The pairs (a, b) of classes whose sets reach the similarity, from their texts."""
    both = pairs.join(texts.select(F.col("node").alias("a"), F.col("text").alias("ta")), "a").join(texts.select(F.col("node").alias("b"), F.col("text").alias("tb")), "b")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Words()
        for batch in batches:
            keep, last, held = [], None, None
            for row, (ta, tb) in enumerate(zip(batch.column("ta"), batch.column("tb"))):
                if last is None or tb != last:
                    last, held = tb, shingle_set(tb.as_py(), width, known)
                own = shingle_set(ta.as_py(), width, known)
                common = len(np.intersect1d(own, held, assume_unique=True))
                if 100 * common >= percent * (len(own) + len(held) - common):
                    keep.append(row)
            yield pa.RecordBatch.from_arrays([batch.column("a").take(pa.array(keep, pa.int64())), batch.column("b").take(pa.array(keep, pa.int64()))], ["a", "b"])

    return both.select("a", "b", "ta", "tb").mapInArrow(work, "a long, b long")


def _near(percent: int):
    """Pairs of a block (or of two) in different components whose bitmaps leave the similarity possible.

    Rows come sorted by sign, lower and upper block; a group has two blocks of rows at most, and groups are cut from
    the stream as they end.
    """
    key = ("sign", "lower", "upper")

    def group(sign: int, lower: int, upper: int, node: np.ndarray, comp: np.ndarray, size: np.ndarray, block: np.ndarray, vec: list[bytes]) -> tuple[list, list]:
        raw = np.frombuffer(b"".join(vec), U).reshape(len(vec), bands(percent)[sign & 63].bits // 64)
        a, b = [], []
        for i in np.flatnonzero(block == lower):
            other = (comp != comp[i]) & (node > node[i]) if lower == upper else (comp != comp[i]) & (block == upper)
            js = np.flatnonzero(other)
            if len(js):
                apart = np.bitwise_count(raw[js] ^ raw[i]).sum(1, dtype=np.int64)
                js = js[apart * (100 + percent) <= (size[js] + size[i]) * (100 - percent)]
                a += np.minimum(node[js], node[i]).tolist()
                b += np.maximum(node[js], node[i]).tolist()
        return a, b

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def flush(last: bool) -> pa.RecordBatch | None:
            table = pa.Table.from_batches(held).combine_chunks()
            held.clear()
            keys = np.stack([table.column(c).to_numpy().astype(np.int64) for c in key])
            cuts = np.flatnonzero(np.append(True, (keys[:, 1:] != keys[:, :-1]).any(0)))
            if not last:
                held.extend(table.slice(int(cuts[-1])).to_batches())  # the open group waits
            ends = np.append(cuts, table.num_rows)
            node, comp, size, block = (table.column(c).to_numpy() for c in ("node", "comp", "n_shingles", "block"))
            vec = table.column("vec").to_pylist()
            a, b = [], []
            for s, e in zip(ends[: len(cuts) - (not last)], ends[1:]):
                if e - s > 1 and (comp[s:e] != comp[s]).any():
                    x, y = group(*(int(v) for v in keys[:, s]), node[s:e], comp[s:e], size[s:e], block[s:e], vec[s:e])
                    a += x
                    b += y
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"]) if a else None

        rows = 0
        for batch in batches:
            if batch.num_rows:
                held.append(batch)
                rows += batch.num_rows
                if rows >= 20_000 and (out := flush(False)):
                    yield out
                rows = sum(x.num_rows for x in held)
        if held and (out := flush(True)):
            yield out

    return work


def join(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles and component_id of every document.

    Documents link when 100 * |intersection| >= percent * |union| of their shingle sets; component_id is the
    least doc_id that links reach. Null or wordless texts: no shingles, their own component. Texts of any length are
    taken whole. Repeated rows are copies of one another; a null doc_id joins a component but never names it. Other
    columns are not read, whatever their names.
    """
    return _joined(identified(docs.select("doc_id", "text")), width, percent).select("doc_id", "n_shingles", "component_id")


def _joined(numbered: tuple[DataFrame, str], width: int, percent: int) -> DataFrame:
    """row, doc_id, n_shingles, component_id of every identified row, and root, the same for all rows of a component; settled."""
    docs, name = numbered
    rows = docs.select(F.col(name).alias("row"), "doc_id", "text")
    keyed = settle(set_keys(rows, width))
    some = keyed.filter("n_shingles > 0")
    classes = settle(some.groupBy("k1", "k2").agg(F.min("row").alias("node")))
    heads = settle(rows.select(F.col("row").alias("node"), "text").join(classes.select("node"), "node", "left_semi"))
    shared = settle(_shared(sign(heads, width, percent)))
    pairs = shared.filter("node <> hub").groupBy("node", "hub").agg(F.count(F.lit(1)).alias("n"))
    first = settle(pairs.groupBy("node").agg(F.max_by("hub", F.struct("n", -F.col("hub"))).alias("hub")).select(F.col("node").alias("a"), F.col("hub").alias("b")))
    needed = _texts(heads, first.select(F.col("a").alias("node")).union(first.select("b")))
    links = settle(_verified(first, needed, width, percent))
    discard(needed)
    label = components(links)

    labelled = shared.join(label, "node", "left").withColumn("comp", F.coalesce("component", "node"))
    mixed = labelled.groupBy("sign").agg(F.min("comp").alias("x"), F.max("comp").alias("y"), F.count(F.lit(1)).alias("n")).filter("x <> y").select("sign", "n")
    unsettled = settle(labelled.join(mixed, "sign").select("sign", "node", "comp", "n"))
    met = settle(vectors(heads.join(unsettled.select("node").distinct(), "node", "left_semi"), width, percent))
    opened = unsettled.withColumn("band", F.col("sign").bitwiseAND(F.lit(63)).cast("int")).join(met, ["node", "band"])
    opened = opened.withColumn("blocks", F.ceil(F.col("n") / BLOCK).cast("int")).withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    opened = opened.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumns({"lower": F.least("block", "other"), "upper": F.greatest("block", "other")})
    dealt = opened.select("sign", "lower", "upper", "node", "comp", "n_shingles", "block", "vec").repartition("sign", "lower", "upper").sortWithinPartitions("sign", "lower", "upper")
    close = dealt.mapInArrow(_near(percent), "a long, b long").distinct()
    tried = first.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    untried = settle(close.join(tried, ["a", "b"], "left_anti"))
    needed = _texts(heads, untried.select(F.col("a").alias("node")).union(untried.select("b")))
    late = settle(_verified(untried, needed, width, percent))
    discard(needed)
    if late.limit(1).count():
        old, label = label, components(links.union(late))
        discard(old)
    named = keyed.join(rows.select("row", "doc_id"), "row").join(classes, ["k1", "k2"], "left").join(label, "node", "left")
    named = named.withColumn("root", F.when(F.col("n_shingles") > 0, F.coalesce("component", "node")).otherwise(F.col("row")))
    least = named.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    out = settle(named.join(least, "root").select("row", "doc_id", "n_shingles", "component_id", "root"))
    for done in (keyed, classes, heads, shared, first, links, unsettled, met, untried, late, label):
        discard(done)
    return out


def keep_one(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """One row of each component stays: that of the least doc_id (null last), by the row and not by its doc_id. Wordless rows all stay."""
    rows, name = identified(docs)
    order = F.struct(F.col("doc_id").isNull(), "doc_id", "row")
    kept = _joined((rows, name), width, percent).groupBy("root").agg(F.min_by("row", order).alias(name)).select(name)
    return rows.join(kept, name, "left_semi").select(*docs.columns)
