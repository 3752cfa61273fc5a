"""Word-level language identification by a linear-chain conditional random field.

Every word is labelled by the posterior marginals of forward-backward, so code-switched text gets spans of
languages; a text's language is the one with the largest mean posterior over all of its words. Word
features: affixes, character n-grams, shape and lexicon membership, hashed into one weight table.
Transitions are learned from training sequences stitched of windows of several documents, which
hold the switches that single-language documents lack.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD = re.compile(r"[^\W\d_]+")
UNKNOWN = "und"


@dataclass(frozen=True)
class Settings:
    """Bounds of the training sample and the fit. docs_per_language documents (the least hashes of their ids) are read of each language."""

    docs_per_language: int = 400
    windows: int = 6
    window: int = 24
    width: int = 1 << 16
    rounds: int = 60
    rate: float = 0.15
    decay: float = 1e-4
    pieces: int = 3  # windows stitched to one training sequence
    lexicon_count: int = 3
    lexicon_share: float = 0.8


def held_out(doc_id: Column) -> Column:
    """True for the quarter of ids that is never learned from."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def features(word: str, lexicon: dict[str, int], width: int) -> list[int]:
    """Hashed features of a lower-cased word."""
    w = f"^{word}$"
    n = len(w)
    found = {w[:k] for k in (2, 3, 4)} | {w[-k:] for k in (2, 3, 4)} | {w[i : i + 2] for i in range(n - 1)} | {w[i : i + 3] for i in range(n - 2)}
    out = [zlib.crc32(f.encode()) % width for f in found]
    out += [zlib.crc32(b"c" + c.encode()) % width for c in set(word) if c > "\x7f"]
    out.append(zlib.crc32(b"n%d" % min(len(word), 12)) % width)
    if (lang := lexicon.get(word)) is not None:
        out.append(zlib.crc32(b"lexicon%d" % lang) % width)
    return out


@dataclass
class Model:
    languages: list[str]
    lexicon: dict[str, int]
    weights: np.ndarray  # width x languages
    moves: np.ndarray  # languages x languages, log
    start: np.ndarray

    def emissions(self, words: list[str]) -> np.ndarray:
        width = len(self.weights)
        lists = [features(w, self.lexicon, width) for w in words]
        at = np.cumsum([0, *map(len, lists)])[:-1]
        return np.add.reduceat(self.weights[np.concatenate(lists)], at, axis=0) if words else np.zeros((0, len(self.languages)), np.float32)


def words_of(text: str) -> list[str]:
    """The lower-cased words, one for each match in the text itself, so that spans count in its own characters."""
    found = WORD.findall(text)
    return " ".join(found).lower().split(" ") if found else []


def forward_backward(scores: np.ndarray, lengths: np.ndarray, moves: np.ndarray, start: np.ndarray, pairs: np.ndarray | None = None) -> np.ndarray:
    """Posterior marginals of all words; sequences stand one after the other, longest first.

    pairs, if given, gets the expected number of each transition: the sum over neighbouring words of the joint
    marginal, forward mass times transition times the next word's potential and backward mass. One step in time serves every sequence that is still running, so a batch costs as many steps as its longest has words.
    """
    offset = np.concatenate([[0], np.cumsum(lengths)[:-1]]).astype(np.int64)
    potential = np.exp(scores - scores.max(1, keepdims=True))
    m, s = np.exp(moves - moves.max()).astype(potential.dtype), np.exp(start - start.max()).astype(potential.dtype)
    alpha = np.empty_like(potential)
    longest = int(lengths[0]) if len(lengths) else 0
    running = np.searchsorted(-lengths, -np.arange(longest), side="left")  # sequences longer than t
    last = None
    for t in range(longest):
        at = offset[: running[t]] + t
        now = potential[at] * (s if t == 0 else last[: running[t]] @ m)
        now /= now.sum(1, keepdims=True)
        alpha[at] = last = now
    out = np.empty_like(potential)
    ahead = np.empty((0, potential.shape[1]), potential.dtype)
    back = m.T.copy()
    for t in range(longest - 1, -1, -1):
        at = offset[: running[t]] + t
        beta = np.ones((len(at), potential.shape[1]), potential.dtype)
        if len(ahead):
            if pairs is not None:
                joint = alpha[at[: len(ahead)]][:, :, None] * m * ahead[:, None, :]
                pairs += (joint / joint.sum((1, 2), keepdims=True)).sum(0)
            beta[: len(ahead)] = ahead @ back
            beta[: len(ahead)] /= beta[: len(ahead)].max(1, keepdims=True)
        post = alpha[at] * beta
        out[at] = post / post.sum(1, keepdims=True)
        ahead = potential[at] * beta
    return out


def fit(windows: list[tuple[str, list[str]]], how: Settings = Settings()) -> Model | None:
    """Maximum likelihood with weight decay by Adam; None if there is nothing to learn from."""
    if not windows:
        return None
    languages = sorted({lang for lang, _ in windows})
    code = {x: i for i, x in enumerate(languages)}
    seen: dict[str, Counter] = defaultdict(Counter)
    for lang, ws in windows:
        for w in set(ws):
            seen[w][code[lang]] += 1
    lexicon = {}
    for w, c in seen.items():
        lang, n = c.most_common(1)[0]
        if n >= how.lexicon_count and n >= how.lexicon_share * sum(c.values()):
            lexicon[w] = lang
    rng = np.random.default_rng(7)
    order = rng.permutation(len(windows))
    runs = [order[i : i + how.pieces] for i in range(0, len(order), how.pieces)]
    vocab = {w: i for i, w in enumerate(seen)}
    sequences = sorted(([(vocab[w], code[windows[j][0]]) for j in run for w in windows[j][1]] for run in runs), key=len, reverse=True)
    lengths = np.array([len(x) for x in sequences])
    word, gold = np.array([p for x in sequences for p in x], np.int64).T
    n, k = len(word), len(languages)
    lists = [features(w, lexicon, how.width) for w in vocab]
    feature, row = np.concatenate(lists), np.repeat(np.arange(len(lists)), [len(x) for x in lists])
    at = np.cumsum([0, *map(len, lists)])[:-1]
    first = np.concatenate([[0], np.cumsum(lengths)[:-1]])
    inner = np.ones(n, bool)
    inner[first] = False
    inner = np.flatnonzero(inner)
    params = [np.zeros((how.width, k)), np.zeros((k, k)), np.zeros(k)]
    hot = np.zeros((n, k))
    hot[np.arange(n), gold] = 1
    true_moves = np.zeros((k, k))
    np.add.at(true_moves, (gold[inner - 1], gold[inner]), 1)
    ms, vs = ([np.zeros_like(p) for p in params] for _ in range(2))
    for step in range(1, how.rounds + 1):
        weights, moves, start = params
        scores = np.add.reduceat(weights[feature], at, axis=0)[word]
        expected = np.zeros((k, k))
        off = forward_backward(scores, lengths, moves, start, expected) - hot
        of_word = np.zeros((len(lists), k))
        np.add.at(of_word, word, off)
        grad_w = np.stack([np.bincount(feature, of_word[row, j], how.width) for j in range(k)], 1) / n
        grads = [grad_w + how.decay * weights, (expected - true_moves) / n + how.decay * moves, off[first].sum(0) / n]
        for i, g in enumerate(grads):
            ms[i] = 0.9 * ms[i] + 0.1 * g
            vs[i] = 0.99 * vs[i] + 0.01 * g * g
            params[i] = params[i] - how.rate * (ms[i] / (1 - 0.9**step)) / (np.sqrt(vs[i] / (1 - 0.99**step)) + 1e-8)
    return Model(languages, lexicon, params[0].astype(np.float32), params[1].astype(np.float32), params[2].astype(np.float32))


def sample(docs: DataFrame, how: Settings = Settings()) -> list[tuple[str, list[str]]]:
    """Windows of words of a bounded, deterministic sample of labelled documents that are not held out.

    One pass counts the languages, one reads the texts of ids whose hash is below a bound
    derived from the count; the windows are spread over the whole text.
    """
    labelled = docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    counts = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not counts:
        return []
    scale = 1 << 30
    bound = F.create_map(*[F.lit(x) for lang, n in counts.items() for x in (lang, min(scale, math.ceil(scale * how.docs_per_language * 1.5 / n)))])
    spread = F.pmod(F.xxhash64("doc_id"), F.lit(scale))
    chosen = labelled.filter(spread < F.element_at(bound, F.col("lang"))).select("lang", spread.alias("spread"), "text")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for lang, where, text in zip(*(batch.column(c).to_pylist() for c in ("lang", "spread", "text"))):
                ws = words_of(text)
                chunks = [ws[i : i + how.window] for i in range(0, len(ws), how.window)]
                step = max(1, len(chunks) // how.windows)
                rows += [(lang, where, i, c) for i, c in enumerate(chunks[::step][: how.windows])]
            cols = list(zip(*rows)) or [[], [], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.string(), pa.int64(), pa.int32(), pa.list_(pa.string())))], ["lang", "spread", "n", "words"])

    most = how.docs_per_language * how.windows * len(counts)
    rows = chosen.mapInArrow(cut, "lang string, spread long, n int, words array<string>").orderBy("spread", "n", "lang", "words").limit(2 * most).collect()
    return [(r["lang"], r["words"]) for r in rows]


def label(docs: DataFrame, model: Model | None, spans: bool = False) -> DataFrame:
    """doc_id, lang_pred, score and, with spans, the runs of equally labelled words (start, end in characters, lang).

    A text that is null or has no letter is ``und`` with score 0. Whole texts are labelled, in batches of bounded words (a longer
    text is a batch of its own). Equal posteriors go to the language that sorts first; repeated rows are labelled
    alike; an empty table gives an empty result; other columns are not read, whatever their names.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    span_type = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("lang", pa.string())]))
    schema = f"doc_id {kind}, lang_pred string, score double" + (", spans array<struct<start:long,end:long,lang:string>>" if spans else "")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k = len(model.languages) if model else 1
        most = 2_000_000 // k
        table: dict[str, int] = {}
        emission = np.zeros((0, k), np.float32)
        for batch in batches:
            texts = batch.column("text").to_pylist()
            pred, score, runs = [UNKNOWN] * len(texts), [0.0] * len(texts), [[] for _ in texts]
            at = 0
            while at < len(texts) and model:
                rows, words, lengths, total = [], [], [], 0
                while at < len(texts) and total < most:
                    text = texts[at]
                    ws = words_of(text) if text else []
                    if ws and (any(map(str.isalpha, ws)) or any(map(str.isalpha, text))):
                        rows.append(at)
                        words.append(ws)
                        lengths.append(len(ws))
                        total += len(ws)
                    at += 1
                if not rows:
                    continue
                if len(table) > 300_000:
                    table, emission = {}, emission[:0]
                new = list({w for ws in words for w in ws} - table.keys())
                if new:
                    emission = np.concatenate([emission, *(model.emissions(new[i : i + 20_000]) for i in range(0, len(new), 20_000))])
                    table.update(zip(new, range(len(table), len(table) + len(new))))
                order = np.argsort(-np.array(lengths), kind="stable")
                ids = np.fromiter((table[w] for i in order for w in words[i]), np.int64, total)
                size = np.array(lengths)[order]
                post = forward_backward(emission[ids], size, model.moves, model.start)
                ends = np.concatenate([[0], np.cumsum(size)])
                mass = np.add.reduceat(post, ends[:-1], axis=0, dtype=np.float64) / size[:, None]
                best = mass.argmax(1)
                for j, i in enumerate(order):
                    pred[rows[i]], score[rows[i]] = model.languages[best[j]], min(1.0, float(mass[j, best[j]]))
                    if spans:
                        runs[rows[i]] = _runs(texts[rows[i]], post[ends[j] : ends[j + 1]].argmax(1), model.languages)
            cols, names = [batch.column("doc_id"), pa.array(pred, pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"]
            if spans:
                cols, names = [*cols, pa.array(runs, span_type)], [*names, "spans"]
            yield pa.RecordBatch.from_arrays(cols, names)

    return docs.select("doc_id", "text").mapInArrow(work, schema)


def _runs(text: str, labels: np.ndarray, languages: list[str]) -> list[dict]:
    """Word labels to character spans of the text itself."""
    out: list[dict] = []
    for m, x in zip(WORD.finditer(text), labels):
        if out and out[-1]["lang"] == languages[x]:
            out[-1]["end"] = m.end()
        else:
            out.append({"start": m.start(), "end": m.end(), "lang": languages[x]})
    return out


def identify(docs: DataFrame, how: Settings = Settings()) -> DataFrame:
    """Learn from the documents that are not held out and predict all: doc_id, held_out, lang_pred, score."""
    model = fit(sample(docs.select("doc_id", "text", "lang"), how), how)
    return label(docs, model).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
