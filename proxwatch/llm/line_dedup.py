"""Line dedup by an exact set-similarity join over the words of lines.

A line is the set of its words; it goes if an earlier line of the corpus (in the order of doc_id, line number) reaches the
Jaccard similarity with it. Equal sets collapse to their first line. Among distinct sets, words are ordered by
rarity: sets that are similar share a word in their short prefixes of rarest words. Words that many lines have are
keyed in pairs instead (similar sets share two words in prefixes one longer). Keys meet in one shuffle, in packed
arrays of many entries a row, and equal sets of a key collapse to their first line there; pairs of a
key pass the length and positional filters and a bitmap bound on their difference, and the survivors are
verified on their words.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, free_name, identified, settle
from .shingles import U, mix, word_hashes

PERCENT = 80
MIN_WORDS = 5  # shorter lines are no passages and stay
BUCKETS = 1 << 22  # of the rarity sketch: one byte each for the executors, whatever the corpus
HOT = 512  # lines with a word from which it is keyed in pairs
LONG = 64  # distinct words from which hot words are keyed alone
GROUP = 1 << 16  # rows of a key that one task may hold; larger keys are dealt in pairs of blocks
BIG = 160  # distinct words from which a line carries a parity bitmap of 512 bits beside that of 128
PART = 200_000  # survivors that leave a task at once in the second round
PACKED = 250_000  # entries that a task deals at once, and those that a part of the keys has on average
SEEN = 1 << 17  # slots of a task's memory of the sets whose entries it has made
FEW = 8  # survivors a line reports per key in the first round; it then leaves the key's comparisons


def _code(count):
    """Rarity code of a count, 0 for at most one line: steps of an eighth of a power of two."""
    return np.minimum(255, np.floor(8 * np.log2(np.maximum(count, 1)))).astype(np.uint8)


def _buffers(texts: pa.Array, size: int = 2_000_000) -> Iterator[tuple[bytes, int, np.ndarray]]:
    """(lower-cased bytes, first row, start of each row) of runs of whole texts of about ``size`` bytes, a newline after each."""
    parts, first, length = [], 0, 0
    for row, text in enumerate(texts):
        data = (text.as_py() or "").encode("utf-8", "surrogatepass").lower()
        parts.append(data)
        length += len(data) + 1
        if length >= size:
            yield b"\n".join([*parts, b""]), first, np.cumsum([0, *(len(p) + 1 for p in parts)])[:-1]
            parts, first, length = [], row + 1, 0
    if parts:
        yield b"\n".join([*parts, b""]), first, np.cumsum([0, *(len(p) + 1 for p in parts)])[:-1]


def _summed(counts: DataFrame) -> np.ndarray:
    """One rarity code a bucket from rows (block, used, n) of 2^16 buckets each: packed offsets and counts. A table of one size, whatever the number of rows."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: dict[int, np.ndarray] = {}  # 64 at most
        for batch in batches:
            for block, used, n in zip(*(batch.column(c).to_pylist() for c in ("block", "used", "n"))):
                total = totals.setdefault(block, np.zeros(1 << 16, np.int64))
                total[np.frombuffer(used, np.uint16)] += np.frombuffer(n, np.int64)
        codes = [_code(x).tobytes() for x in totals.values()]
        yield pa.RecordBatch.from_arrays([pa.array(list(totals), pa.int32()), pa.array(codes, pa.binary())], ["block", "codes"])

    table = np.zeros(BUCKETS, np.uint8)
    for r in counts.repartition("block").mapInArrow(add, "block int, codes binary").collect():  # 64 rows of 64 KB
        table[r["block"] << 16 : (r["block"] + 1) << 16] = np.frombuffer(r["codes"], np.uint8)
    return table


def rarity(docs: DataFrame) -> np.ndarray:
    """One code a bucket from the occurrences of its words in all texts: an upper bound of the lines that hold a word."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, held, n = np.zeros(BUCKETS, np.int64), [], 0
        for batch in batches:
            for data, _, _ in _buffers(batch.column(0)):
                held.append((word_hashes(data)[0] & U(BUCKETS - 1)).astype(np.int32))
                n += len(held[-1])
                if n > BUCKETS:
                    total += np.bincount(np.concatenate(held), minlength=BUCKETS)
                    held, n = [], 0
        if held:
            total += np.bincount(np.concatenate(held), minlength=BUCKETS)
        for block, own in enumerate(total.reshape(-1, 1 << 16)):
            used = np.flatnonzero(own)
            if len(used):
                cols = [pa.array([block], pa.int32()), *(pa.array([x.tobytes()], pa.binary()) for x in (used.astype(np.uint16), own[used]))]
                yield pa.RecordBatch.from_arrays(cols, ["block", "used", "n"])

    return _summed(docs.select("text").mapInArrow(count, "block int, used binary, n binary"))


def _keys(tokens: np.ndarray, code: np.ndarray, pos: np.ndarray, size: np.ndarray, line: np.ndarray, percent: int, hot: int) -> tuple[np.ndarray, ...]:
    """(line, key, position, blocks) of all lines' prefixes; tokens stand by line, then rarest first."""
    need = (size * percent + 99) // 100
    prefix = size - need + 1
    high = code > hot
    with np.errstate(over="ignore"):
        alone = (pos < prefix) & (code > 0) & (~high | (size >= LONG))
        out = [(line[alone], mix(tokens[alone]), pos[alone], code[alone])]
        paired = np.flatnonzero(high & (pos < prefix + 1) & (size < LONG * 100 // percent + 1))
        for d in range(1, int(prefix[paired].max()) + 1 if len(paired) else 0):
            a, b = paired[:-d], paired[d:]
            both = line[a] == line[b]
            if not both.any():
                break
            a, b = a[both], b[both]
            out.append((line[a], mix(mix(tokens[a]) + tokens[b]), pos[a], code[a]))
    return tuple(np.concatenate(x) for x in zip(*out))


def _dealt(line: np.ndarray, key: np.ndarray, place: np.ndarray, code: np.ndarray, home: np.ndarray, group: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(line, key, meta) of prefix entries: those of a key with more rows than a group stand once for each pair of blocks that their own block is in.

    meta: place, side (2 meets all rows of its key, 0 and 1 each other) and a bit for open rows. home: a hash of each line's set, for its block.
    """
    blocks = np.ceil(2.0 ** ((code.astype(np.int64) + 1) / 8) / group).astype(np.int64)
    many = blocks > 1
    if not many.any():
        return line, key, place << 3 | 2 << 1
    one = ~many
    n = blocks[many]
    times = lambda x: np.repeat(x[many], n)
    own = np.repeat((home[line[many]] % n.astype(U)).astype(np.int64), n)
    other = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    low, high = np.minimum(own, other), np.maximum(own, other)
    side = np.where(own == other, 2, np.where(own < other, 0, 1))
    split = mix(mix(times(key) + U(1)) + (low << 32 | high).astype(U))
    join = lambda x, y: np.concatenate([x[one], y])
    return join(line, times(line)), join(key, split), join(place << 3 | 2 << 1, times(place) << 3 | side << 1)


#: Of an entry, a whole number each; far is its row in ``big``, -1 for none. The high half of ``line`` is the line's number, the low one its size.
FIELDS = ("key", "doc_id", "line", "meta", "f1", "f2", "k1", "far")
HASHES = (0, 4, 5, 6)  # those of them that no order compresses


def _pack(columns: list[np.ndarray], big: np.ndarray, hashes: tuple[int, ...]) -> bytes:
    """Columns of 64-bit whole numbers and large bitmaps as bytes; each column but hashes by the planes of its bytes, which compress well."""
    n = len(columns[0])
    plain = [np.ascontiguousarray(c.astype(np.int64, copy=False)) for c in columns]
    own = [c if i in hashes else np.ascontiguousarray(c.view(np.uint8).reshape(n, 8).T) for i, c in enumerate(plain)]
    return b"".join([np.array([n, len(big)], np.int64), *own, np.ascontiguousarray(big)])


def _unpack(data: bytes, width: int, hashes: tuple[int, ...], at: int = 0) -> tuple[list[np.ndarray], np.ndarray, int]:
    """The columns, the bitmaps and the end of what _pack wrote at a place of data."""
    n, many = np.frombuffer(data, np.int64, 2, at).tolist()
    at += 16
    columns = []
    for i in range(width):
        columns.append(np.frombuffer(data, np.int64, n, at) if i in hashes else np.ascontiguousarray(np.frombuffer(data, np.uint8, 8 * n, at).reshape(8, n).T).view(np.int64).ravel())
        at += 8 * n
    return columns, np.frombuffer(data, U, 8 * many, at).reshape(many, 8), at + 64 * many


def _stored(data: bytes) -> dict:
    """The entries that a row of lines() holds, by FIELDS, and big."""
    (doc, line, f1, f2, k1, far), big, end = _unpack(data, 6, (2, 3, 4))
    (own, key, meta), _, _ = _unpack(data, 3, (1,), end)
    return {"key": key, "doc_id": doc[own], "line": line[own], "meta": meta, "f1": f1[own], "f2": f2[own], "k1": k1[own], "far": far[own], "big": big}


def _joined(parts: list[dict]) -> dict:
    """Entries of several parts as one."""
    at = np.cumsum([0, *(len(p["big"]) for p in parts)])
    out = {c: np.concatenate([p[c] for p in parts]) for c in FIELDS if c != "far"}
    out["far"] = np.concatenate([np.where(p["far"] < 0, -1, p["far"] + a) for p, a in zip(parts, at)])
    return out | {"big": np.concatenate([p["big"] for p in parts])}


def _taken(g: dict, at: np.ndarray) -> dict:
    """Some entries, with the bitmaps that they need."""
    out = {c: g[c][at] for c in FIELDS}
    rows, far = np.unique(out["far"][out["far"] >= 0], return_inverse=True)
    out["far"][out["far"] >= 0] = far
    return out | {"big": g["big"][rows]}


def lines(docs: DataFrame, codes: np.ndarray, percent: int = PERCENT, min_words: int = MIN_WORDS, hot: int = HOT, group: int = GROUP) -> DataFrame:
    """doc_id, line_no and set key of every line of min_words words; some rows hold the packed prefix entries of the lines about them, and their number.

    A task makes no entries for a line of whose set it remembers an earlier one: equal sets have equal keys, and the first of them stands for all.
    """
    limit = int(_code(np.array(hot)))

    def fresh(k1: np.ndarray, k2: np.ndarray, doc: np.ndarray, no: np.ndarray, seen: np.ndarray) -> np.ndarray:
        """True where no equal set at an earlier place is known."""
        order = np.lexsort((no, doc, k2, k1))
        own = np.append(True, (k1[order][1:] != k1[order][:-1]) | (k2[order][1:] != k2[order][:-1]))
        first = order[own[: len(order)]]
        slot = k1[first] & (SEEN - 1)
        known = seen[slot]
        earlier = (known[:, 2] < doc[first]) | ((known[:, 2] == doc[first]) & (known[:, 3] < no[first]))
        first = first[~((known[:, 4] == 1) & (known[:, 0] == k1[first]) & (known[:, 1] == k2[first]) & earlier)]
        seen[k1[first] & (SEEN - 1)] = np.stack([k1[first], k2[first], doc[first], no[first], np.ones(len(first), np.int64)], 1)
        out = np.zeros(len(k1), bool)
        out[first] = True
        return out

    def arrays(ids: pa.Array, row: np.ndarray, no: np.ndarray, line: np.ndarray, token: np.ndarray, seen: np.ndarray) -> pa.RecordBatch:
        n = len(row)
        code = codes[(token & U(BUCKETS - 1)).astype(np.int64)]
        # one sort orders by line, rarity and token, and brings repeats together
        key = line << 52 | code.astype(np.int64) << 44 | (token >> U(20)).astype(np.int64)
        order = np.argsort(key)
        line, code, token = line[order], code[order], token[order]
        own = np.append(True, (token[1:] != token[:-1]) | (line[1:] != line[:-1]))
        line, code, token = line[own], code[own], token[own]
        start = np.searchsorted(line, np.arange(n))
        k1, k2 = (np.add.reduceat(x, start).view(np.int64) for x in (mix(token + U(3)), mix(token ^ U(0x9E3779B97F4A7C15))))
        doc = ids.take(pa.array(row)).to_numpy(zero_copy_only=False).astype(np.int64)
        new = fresh(k1, k2, doc, no, seen)
        kept = new[line]
        line, code, token = (np.cumsum(new) - 1)[line[kept]], code[kept], token[kept]
        m = int(new.sum())
        start = np.searchsorted(line, np.arange(m))
        size = np.diff(np.append(start, len(line)))
        pack = None
        if m:
            k_line, keys, k_pos, k_code = _keys(token, code, np.arange(len(line)) - start[line], size[line], line, percent, limit)
            k_line, keys, meta = _dealt(k_line, keys, k_pos.astype(np.int64), k_code, mix(k1[new].view(U)), group)
            mixed = mix(token)
            bit = U(1) << (mixed & U(63))
            side = (mixed >> U(6) & U(1)).astype(bool)
            parity = [np.bitwise_xor.reduceat(np.where(side == x, bit, U(0)), start).view(np.int64) for x in (False, True)]
            long = size >= BIG
            far = np.where(long, np.cumsum(long) - 1, -1)
            big = np.zeros((int(long.sum()), 8), U)
            of = np.flatnonzero(long[line])
            np.bitwise_xor.at(big, (far[line[of]], (mixed[of] >> U(7) & U(7)).astype(np.int64)), bit[of])
            pack = _pack([doc[new], no[new].astype(np.int64) << 32 | size, *parity, k1[new], far], big, (2, 3, 4)) + _pack([k_line, keys.view(np.int64), meta], big[:0], (1,))
        rest = [None] * (n - 1)
        cols = [pa.array(doc), pa.array(no.astype(np.int32)), pa.array(k1), pa.array(k2), pa.array([len(keys) if m else 0, *rest], pa.int64()), pa.array([pack, *rest], pa.binary())]
        return pa.RecordBatch.from_arrays(cols, ["doc_id", "line_no", "k1", "k2", "entries", "pack"])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros((SEEN, 5), np.int64)
        for batch in batches:
            for data, first, offset in _buffers(batch.column("text")):
                token, start, line = word_hashes(data)
                n_words = np.bincount(line) if len(line) else np.zeros(0, np.int64)
                use = np.flatnonzero(n_words >= min_words)  # lines of the buffer
                ends = np.cumsum(n_words)
                row = np.searchsorted(offset, start[(ends - n_words)[use]], side="right") - 1
                newlines = np.searchsorted(np.flatnonzero(np.frombuffer(data, np.uint8) == 10), offset)  # before each row
                no = use - newlines[row]
                for at in range(0, len(use), 2000):
                    part = use[at : at + 2000]
                    n = n_words[part]
                    own = np.repeat(np.arange(len(part)), n)
                    words = np.arange(len(own)) + np.repeat(ends[part] - np.cumsum(n), n)
                    yield arrays(batch.column("doc_id"), row[at : at + 2000] + first, no[at : at + 2000], own, token[words], seen)

    return docs.select("doc_id", "text").mapInArrow(work, "doc_id long, line_no int, k1 long, k2 long, entries long, pack binary")


def _deal(wide: DataFrame) -> DataFrame:
    """(part, pack): the entries of all lines, a part of the keys in a partition; the parts follow the number of entries."""
    total = wide.agg(F.sum("entries")).first()[0] or 0
    parts = max(1, -(-total // PACKED))

    def cut(held: list[dict]) -> Iterator[pa.RecordBatch]:
        g = _joined(held)
        part = ((g["key"].view(U) >> U(24)) % U(parts)).astype(np.int64)
        order = np.argsort(part)
        ends = np.flatnonzero(np.append(part[order][1:] != part[order][:-1], True)) + 1
        packs, numbers = [], []
        for a, b in zip([0, *ends[:-1].tolist()], ends.tolist()):
            own = _taken(g, order[a:b])
            packs.append(_pack([own[c] for c in FIELDS], own["big"], HASHES))
            numbers.append(int(part[order[a]]))
        yield pa.RecordBatch.from_arrays([pa.array(numbers, pa.int32()), pa.array(packs, pa.binary())], ["part", "pack"])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            for pack in batch.column("pack"):
                held.append(_stored(pack.as_py()))
                n += len(held[-1]["key"])
                if n >= PACKED:
                    yield from cut(held)
                    held, n = [], 0
        if n:
            yield from cut(held)

    return wide.filter("entries > 0").select("pack").mapInArrow(work, "part int, pack binary").repartitionById(parts, "part")


def _meet(percent: int, few: int | None):
    """Candidate pairs of each key's rows: functions of rows that come sorted by key, and of packed parts that hold all rows of their keys.

    Of equal sets the first alone is compared. Side 2 rows meet all rows of their key, sides 0 and 1 each other. few: survivors after which a row leaves its key's
    comparisons (a row without an earlier line names it and the key then, which may hold more); None: all, and only open rows look for earlier ones.
    """
    names = ["a_doc", "a_line", "b_doc", "b_line", "full"]

    def close(g: dict, later: np.ndarray, earlier: np.ndarray, most: np.ndarray) -> np.ndarray:
        """False where both lines have large bitmaps and these differ in too many bits."""
        x, y = g["far"][later], g["far"][earlier]
        both = np.flatnonzero((x >= 0) & (y >= 0))
        ok = np.ones(len(later), bool)
        if len(both):
            ok[both] = np.bitwise_count(g["big"][x[both]] ^ g["big"][y[both]]).sum(1, dtype=np.int64) <= most[both]
        return ok

    def pairs(g: dict, start: np.ndarray, found: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(later, earlier) survivors of runs of equal keys, all runs at once, in parts of bounded size; found counts each row's."""
        size, place, side = g["line"] & 0xFFFFFFFF, g["meta"] >> 3, g["meta"] >> 1 & 3
        out: list[tuple[np.ndarray, np.ndarray]] = []
        held = 0
        back = np.arange(len(start)) - start  # earlier rows of the key
        active = np.flatnonzero(g["meta"] & 1) if few is None else np.arange(len(start))
        d = 0
        while True:
            d += 1
            active = active[back[active] >= d]
            if few is not None:
                active = active[found[active] < few]
            if out and (not len(active) or (few is None and held > PART)):
                yield tuple(np.concatenate(x) for x in zip(*out))
                out, held = [], 0
            if not len(active):
                return
            later, earlier = active, active - d
            n, m = size[later], size[earlier]
            ok = (100 * np.minimum(n, m) >= percent * np.maximum(n, m)) & ((side[later] == 2) | (side[later] != side[earlier]))
            later, earlier, n, m = later[ok], earlier[ok], n[ok], m[ok]
            need = -(-percent * (n + m) // (100 + percent))
            ok = np.minimum(n - place[later], m - place[earlier]) >= need
            apart = sum(np.bitwise_count((g[f][later] ^ g[f][earlier]).view(U)).astype(np.int64) for f in ("f1", "f2"))
            ok &= apart <= n + m - 2 * need
            if ok.any():
                later, earlier, most = later[ok], earlier[ok], (n + m - 2 * need)[ok]
                if (most >= 2 * (BIG * (100 - percent)) // (100 + percent)).any():
                    ok = close(g, later, earlier, most)
                    later, earlier = later[ok], earlier[ok]
                out.append((later, earlier))
                held += len(later)
                found[later] += 1

    def shared(key: np.ndarray) -> np.ndarray:
        """The places of keys that stand several times, by key."""
        order = np.argsort(key)
        same = np.diff(key[order]) == 0
        return order[np.append(same, False) | np.append(False, same)]

    def firsts(g: dict, at: np.ndarray) -> np.ndarray:
        """Those of the places that hold no later one of equal sets of a key."""
        kind = mix(mix(g["key"][at].view(U)) + g["k1"][at].view(U))
        several = shared(kind)
        if not len(several):
            return at
        order = several[np.lexsort((g["line"][at[several]], g["doc_id"][at[several]], kind[several]))]
        again = np.logical_and.reduce([np.diff(g[c][at[order]]) == 0 for c in ("key", "k1", "f1", "f2")])
        kept = np.ones(len(at), bool)
        kept[order[1:][again]] = False
        return at[kept]

    def flush(g: dict) -> Iterator[pa.RecordBatch]:
        if not len(g["key"]):
            return
        at = firsts(g, shared(g["key"]))
        at = at[shared(g["key"][at])] if len(at) else at
        if not len(at):
            return
        at = at[np.lexsort((g["line"][at], g["doc_id"][at], g["key"][at]))]
        g = {c: g[c][at] for c in FIELDS} | {"big": g["big"]}
        key = g["key"]
        cuts = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
        lengths = np.diff(np.append(cuts, len(key)))
        found = np.zeros(len(key), np.int64)
        for later, earlier in pairs(g, np.repeat(cuts, lengths), found):  # with few, all in one part: its bound bounds it
            cols = [c for i in (later, earlier) for c in (g["doc_id"][i], g["line"][i] >> 32)]
            kind = np.zeros(len(later), U)
            for c in cols:
                kind = mix(kind + c.view(U))
            order = np.argsort(kind)  # a pair that meets under several keys is reported once
            again = np.logical_and.reduce([np.diff(c[order]) == 0 for c in cols])
            at = order[np.append(True, ~again)]
            a_doc, a_line, b_doc, b_line = (c[at] for c in cols)
            yield pa.RecordBatch.from_arrays([pa.array(a_doc), pa.array(a_line.astype(np.int32)), pa.array(b_doc), pa.array(b_line.astype(np.int32)), pa.nulls(len(at), pa.int64())], names)
        full = np.flatnonzero(found == few) if few is not None else []
        if len(full):
            none = (pa.nulls(len(full), t) for t in (pa.int64(), pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(g["doc_id"][full]), pa.array((g["line"][full] >> 32).astype(np.int32)), *none, pa.array(key[full])], names)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict] = []
        n = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            new = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in FIELDS if c != "far"}
            there = np.array([x is not None for x in batch.column("big").to_pylist()], bool)
            big = np.frombuffer(b"".join(x for x in batch.column("big").to_pylist() if x is not None), U).reshape(-1, 8)
            held.append(new | {"far": np.where(there, np.cumsum(there) - 1, -1), "big": big})
            n += batch.num_rows
            if n >= 100_000 and held[0]["key"][0] != new["key"][-1]:
                g = _joined(held)
                last = np.searchsorted(g["key"], g["key"][-1])  # the open key waits
                yield from flush(_taken(g, np.arange(last)))
                held = [_taken(g, np.arange(last, len(g["key"])))]
                n = len(held[0]["key"])
        if held:
            yield from flush(_joined(held))

    def parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[dict]] = {}
        for batch in batches:
            for part, pack in zip(batch.column("part").to_pylist(), batch.column("pack")):
                columns, big, _ = _unpack(pack.as_py(), len(FIELDS), HASHES)
                held.setdefault(part, []).append(dict(zip(FIELDS, columns)) | {"big": big})
        for own in held.values():
            yield from flush(_joined(own))

    return rows, parts


def _with_keys(wide: DataFrame, keys: DataFrame) -> DataFrame:
    """The entries of all lines whose key may be among the wanted ones: a table of buckets leaves out most others before they are dealt."""
    low = F.col("key").bitwiseAND(F.lit(BUCKETS - 1))
    used = F.collect_set(low.bitwiseAND(F.lit(0xFFFF)).cast("int"))
    wanted = np.zeros(BUCKETS, bool)
    for r in keys.groupBy(F.shiftright(low, 16).cast("int").alias("block")).agg(used.alias("used")).collect():  # 64 rows of 65,536 at most
        wanted[(r["block"] << 16) + np.array(r["used"], np.int64)] = True
    names = [c for c in FIELDS if c != "far"]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for pack in batch.column("pack"):
                g = _stored(pack.as_py())
                g = _taken(g, np.flatnonzero(wanted[g["key"] & (BUCKETS - 1)]))
                big = [g["big"][i].tobytes() if i >= 0 else None for i in g["far"].tolist()]
                cols = [*(pa.array(g[c]) for c in names), pa.array((g["line"] >> 32).astype(np.int32)), pa.array(big, pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, [*names, "line_no", "big"])

    return wide.filter("entries > 0").select("pack").mapInArrow(work, f"{', '.join(f'{c} long' for c in names)}, line_no int, big binary")


def _texts(docs: DataFrame, need: DataFrame) -> DataFrame:
    """(doc_id, line_no, line) of the needed lines only."""
    wanted = need.groupBy("doc_id").agg(F.collect_list("line_no").alias("wanted"))

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, no, out = [], [], []
            for d, text, lines_wanted in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "wanted"))):
                parts = (text or "").split("\n")
                for i in lines_wanted:
                    if i < len(parts):
                        ids.append(d)
                        no.append(i)
                        out.append(parts[i])
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(no, pa.int32()), pa.array(out, pa.string())], ["doc_id", "line_no", "line"])

    return settle(docs.join(wanted, "doc_id").select("doc_id", "text", "wanted").mapInArrow(pick, "doc_id long, line_no int, line string"))


def _verify(pairs: DataFrame, texts: DataFrame, percent: int) -> DataFrame:
    """The later lines (a) that reach the similarity with the earlier one of their pair."""

    def side(s: str) -> DataFrame:
        return texts.select(F.col("doc_id").alias(f"{s}_doc"), F.col("line_no").alias(f"{s}_line"), F.col("line").alias(f"{s}_text"))

    both = pairs.join(side("a"), ["a_doc", "a_line"]).join(side("b"), ["b_doc", "b_line"]).select("a_doc", "a_line", "a_text", "b_text")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for i, (x, y) in enumerate(zip(batch.column("a_text").to_pylist(), batch.column("b_text").to_pylist())):
                x, y = (set(t.encode("utf-8", "surrogatepass").lower().split()) for t in (x, y))
                common = len(x & y)
                if 100 * common >= percent * (len(x) + len(y) - common):
                    keep.append(i)
            yield pa.RecordBatch.from_arrays([batch.column(c).take(pa.array(keep, pa.int64())) for c in ("a_doc", "a_line")], ["doc_id", "line_no"])

    return both.mapInArrow(work, "doc_id long, line_no int").distinct()


def decide(docs: DataFrame, percent: int = PERCENT, min_words: int = MIN_WORDS, hot: int = HOT, group: int = GROUP, few: int = FEW) -> DataFrame:
    """doc_id, line_no and near (False: its word set stood before; True: a similar one did) of every line that goes.

    Null and empty texts have no lines to remove; a line of any length is one set of words. Every row is a document of
    its own, whatever its doc_id; columns other than doc_id and text are not read.
    """
    rows, row = identified(docs.select("doc_id", "text"))
    gone = _decide(rows.withColumnRenamed(row, "row"), percent, min_words, hot, group, few)
    flat = gone.select("row", F.explode("removed").alias("line_no"), F.array_contains("copies", F.col("line_no")).alias("copy"))
    return flat.join(rows.withColumnRenamed(row, "row").select("row", "doc_id"), "row").select("doc_id", "line_no", (~F.col("copy")).alias("near"))


def _decide(rows: DataFrame, percent: int = PERCENT, min_words: int = MIN_WORDS, hot: int = HOT, group: int = GROUP, few: int = FEW) -> DataFrame:
    """row, removed (all its line numbers that go, in order) and copies (those whose word set stood before), settled; below, doc_id is the row's."""
    docs = rows.select(F.col("row").alias("doc_id"), "text")
    wide = settle(lines(docs, rarity(docs), percent, min_words, hot, group), "snappy")
    rows_meet, parts_meet = _meet(percent, None)[0], _meet(percent, few)[1]
    schema = "a_doc long, a_line int, b_doc long, b_line int, full long"

    def verified(found: DataFrame) -> DataFrame:
        found = settle(found.select("a_doc", "a_line", "b_doc", "b_line").distinct())
        need = found.select(F.col("a_doc").alias("doc_id"), F.col("a_line").alias("line_no")).union(found.select("b_doc", "b_line")).distinct()
        texts = _texts(docs, need)
        near = settle(_verify(found, texts, percent))
        discard(found)
        discard(texts)
        return near

    met = settle(_deal(wide).mapInArrow(parts_meet, schema))
    near = verified(met.filter("full is null"))
    # (line, key) where a line left the comparisons early, of lines whose reported survivors all failed
    left = met.filter("full is not null").select(F.col("a_doc").alias("doc_id"), F.col("a_line").alias("line_no"), F.col("full").alias("key")).distinct().join(near, ["doc_id", "line_no"], "left_anti")
    left = settle(left.select("doc_id", "line_no", "key", F.lit(1).cast("long").alias("open")))
    if left.limit(1).count():
        keys = left.select("key").distinct()
        placed = _with_keys(wide, keys).join(keys, "key", "left_semi")
        rest = placed.join(left, ["doc_id", "line_no", "key"], "left").withColumn("meta", F.col("meta").bitwiseOR(F.coalesce("open", F.lit(0)))).drop("line_no", "open")
        again = settle(rest.repartition("key").sortWithinPartitions("key").mapInArrow(rows_meet, schema))
        late = verified(again)
        near = settle(near.union(late).distinct())
        discard(again)
        discard(late)
    for done in (met, left):
        discard(done)
    every = wide.select("doc_id", "line_no", "k1", "k2")
    first = every.groupBy("k1", "k2").agg(F.min(F.struct("doc_id", "line_no")).alias("p")).select("k1", "k2", F.col("p.doc_id").alias("first_doc"), F.col("p.line_no").alias("first_line"))
    copies = every.join(first, ["k1", "k2"]).filter("doc_id <> first_doc or line_no <> first_line").select("doc_id", "line_no", F.col("line_no").alias("copy"))
    # the lines of near are firsts of their sets, and no copies
    away = copies.union(near.select("doc_id", "line_no", F.lit(None).cast("int"))).groupBy(F.col("doc_id").alias("row"))
    gone = settle(away.agg(F.sort_array(F.collect_set("line_no")).alias("removed"), F.collect_list("copy").alias("copies")))
    for done in (wide, near):
        discard(done)
    return gone


def digest(docs: DataFrame, percent: int = PERCENT, **how) -> DataFrame:
    """doc_id, n_lines (with min_words words or not), n_copies and n_near removed, and the removed line numbers, per document."""
    rows, row = identified(docs.select("doc_id", "text"))
    rows = rows.withColumnRenamed(row, "row")
    gone = _decide(rows, percent, **how).select("row", F.size("copies").cast("long").alias("n_copies"), (F.size("removed") - F.size("copies")).cast("long").alias("n_near"), "removed")
    base = rows.select("row", F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.size(F.split("text", "\n")), F.lit(0)).cast("long").alias("n_lines"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return base.join(gone, "row", "left").select("doc_id", "n_lines", zero("n_copies"), zero("n_near"), F.coalesce("removed", F.array().cast("array<int>")).alias("removed"))


def drop_lines(docs: DataFrame, percent: int = PERCENT, **how) -> DataFrame:
    """docs without their later matching lines; every document and all its other columns, of whatever names, stay."""
    rows, row = identified(docs)
    gone = _decide(rows.select(F.col(row).alias("row"), "text"), percent, **how).select(F.col("row").alias(row), F.col("removed").alias(free_name(rows, "removed")))
    both = rows.join(gone, row, "left").drop(row)
    at = both.columns.index("text")
    kept = both.columns[:-1]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = []
            for text, gone_lines in zip(batch.column(at).to_pylist(), batch.column(len(kept)).to_pylist()):
                if text is not None and gone_lines:
                    out = set(gone_lines)
                    text = "\n".join(x for i, x in enumerate(text.split("\n")) if i not in out)
                texts.append(text)
            cols = [batch.column(i) for i in range(len(kept))]
            cols[at] = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays(cols, kept)

    return both.mapInArrow(cut, docs.schema)
