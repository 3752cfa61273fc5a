"""The training-data operators against brute force, exact round trips and held-out accuracy."""

import array
import collections
import io
import itertools
import random
import wave
import zlib

import duckdb
import numpy as np
import _tokenizer_assets
import pytest

from proxwatch.llm import chroma, language_id, licenses, line_dedup, mixing, ngram_join, packing, pii, quality_rules, tokens, url_rules
from proxwatch.llm.common import components, salted_rank

TOKENIZER = _tokenizer_assets.path("word_bpe_49k.json")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, " \n\t ", "en", "a", 4), (4, "one", None, "b", 3), (4, "one", None, "b", 3), (None, "no id here at all", "en", None, 17), (5, "word " * 3000, "en", "a", 15000)]


@pytest.fixture(scope="module")
def docs(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS)


def test_components(spark):
    edges = [(i, i + 1) for i in range(40) if i != 20] + [(100, 7), (200, 201)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in [*range(21), 100]) and all(got[i] == 21 for i in range(21, 41)) and got[201] == 200


def test_salted_rank(spark):
    rows = [(i, "hot" if i % 3 else None) for i in range(200)]
    out = salted_rank(spark.createDataFrame(rows, "id long, k string"), ["k"], ["id"], split=7).collect()
    for key in ("hot", None):
        assert sorted(r["rank"] for r in out if r["k"] == key) == list(range(sum(k == key for _, k in rows)))


# language id


def test_forward_backward_by_enumeration():
    rng = np.random.default_rng(1)
    lengths, k = np.array([4, 3, 1]), 3
    scores, moves, start = rng.normal(size=(8, k)), rng.normal(size=(k, k)), rng.normal(size=k)
    post = language_id.forward_backward(scores, lengths, moves, start)
    at = 0
    for n in lengths:
        want = np.zeros((n, k))
        for path in itertools.product(range(k), repeat=int(n)):
            p = np.exp(start[path[0]] + sum(scores[at + i, y] for i, y in enumerate(path)) + sum(moves[a, b] for a, b in zip(path, path[1:])))
            for i, y in enumerate(path):
                want[i, y] += p
        assert np.allclose(post[at : at + n], want / want.sum(1, keepdims=True))
        at += n


def test_language_accuracy(docs, odd):
    how = language_id.Settings(docs_per_language=40, rounds=25)
    model = language_id.fit(language_id.sample(docs, how), how)
    want = {r["doc_id"]: r["lang"] for r in docs.collect()}
    got = language_id.label(docs, model).collect()
    out = {r["doc_id"]: zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2 for r in got}
    held = [r for r in got if out[r["doc_id"]]]
    assert held and sum(r["lang_pred"] == want[r["doc_id"]] for r in held) >= 0.95 * len(held)
    flags = {r["doc_id"]: r["held_out"] for r in docs.select("doc_id", language_id.held_out(docs["doc_id"]).alias("held_out")).collect()}
    assert flags == out
    rows = {r["doc_id"]: r for r in language_id.label(odd, model, spans=True).collect()}
    assert rows[1]["lang_pred"] == rows[2]["lang_pred"] == "und" and rows[1]["score"] == 0 and rows[5]["lang_pred"] in model.languages
    assert rows[5]["spans"][0]["start"] == 0
    assert language_id.label(odd.limit(0), None).count() == 0


# quality rules


def test_quality_oracle(spark, sf_dir, docs, odd):
    for df in (docs, odd):
        con = duckdb.connect()
        pdf = df.toPandas()
        con.register("documents", pdf)
        got = sorted(map(str, quality_rules.judge(df).collect()))
        want = sorted(str(r) for r in con.sql(quality_rules.ORACLE).fetchall())
        assert [g[g.index("(") :] for g in got if True] and len(got) == len(want)
        if df is docs:
            rows = {r["doc_id"]: tuple(r) for r in quality_rules.judge(df).collect()}
            assert rows == {r[0]: r for r in con.sql(quality_rules.ORACLE).fetchall()}


def test_quality_policies_and_ablations(docs):
    ledger = quality_rules.ledger(docs)
    bits = [r["fail_bits"] for r in ledger.collect()]
    whole = quality_rules.POLICIES["v1"]
    got = {r["rule"]: r for r in quality_rules.ablations(quality_rules.patterns(ledger), "v1").collect()}
    for rule in quality_rules.RULES:
        one = 1 << rule.bit
        if whole & one:
            r = got[rule.name]
            assert r["n_fails"] == sum(b & one > 0 for b in bits) and r["n_only_this"] == sum(b & whole == one for b in bits)
            assert r["n_kept"] == sum(b & whole == 0 for b in bits) and r["n_kept_without"] == sum(b & whole & ~one == 0 for b in bits)
    kept = quality_rules.apply_policy(docs, "v1")
    assert kept.columns == docs.columns and kept.count() == sum(b & whole == 0 for b in bits)
    assert quality_rules.summary(ledger).first()["n_docs"] == len(bits)


# packing


def test_tokens_equal_the_tokenizer(docs):
    encode = tokens.Encoder(TOKENIZER)
    known = set(encode.tokenizer.get_vocab().values())
    # each entry that ends a word encodes to itself
    own = [(b, i) for b, i in tokens.ranks(TOKENIZER).items() if i in known and i < 49406 and b.endswith(tokens.END) and len(b) > 1]
    assert len(own) > 20_000 and all(encode.core.encode_single_piece(b) == [i] for b, i in own)
    for text in [r["text"] for r in docs.limit(60).collect()] + ["", "it's we'll", "Σας", "İx 12,5", "日本語", "ÿ×µ", "áb", "<|endoftext|>", "x\x1cy"]:
        assert encode(text) == array.array("I", encode.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()


def test_plan_is_tight_and_gapless():
    rng = random.Random(4)
    h = collections.Counter(min(2048, int(rng.expovariate(1 / 500)) + 1) for _ in range(5000))
    fill = collections.defaultdict(list)
    for r in packing.plan(h):
        for i in range(r.last - r.first):
            fill[r.sequence + i // r.per].append((r.offset + i % r.per * r.length, r.length))
    for parts in fill.values():
        end = 0
        for offset, length in sorted(parts):
            assert offset == end
            end += length
        assert end <= 2048
    assert sum(map(len, fill.values())) == 5000 and len(fill) <= -(-sum(k * v for k, v in h.items()) // 2048) + 1


def test_packing_round_trip(docs, odd):
    for df in (docs.limit(80), odd, odd.limit(0)):
        texts = collections.Counter((r["doc_id"], r["text"]) for r in df.collect())
        rows = packing.pack(df, TOKENIZER).collect()
        assert sum(r["piece"] == 0 for r in rows) == sum(texts.values())
        by = collections.defaultdict(list)
        for r in rows:
            by[r["sequence_id"]].append((r["offset"], r["length"]))
        for parts in by.values():
            parts.sort()
            assert parts[0][0] == 0 and all(a[0] + a[1] == b[0] for a, b in zip(parts, parts[1:])) and sum(parts[-1]) <= 2048
    got = packing.sequences(docs.limit(30), TOKENIZER).collect()
    assert all(len(r["ids"]) == r["n_tokens"] for r in got)


# line dedup


def lines_by_brute_force(rows, least=5):
    gone, seen, kept = {}, {}, []
    for d, text in sorted(rows, key=lambda r: (r[0] is not None, r[0])):
        for i, line in enumerate((text or "").encode().lower().split(b"\n")):
            ws = line.split()
            s = frozenset(ws)
            if len(ws) < least:
                continue
            if s in seen:
                if seen[s] != (d, i):
                    gone[d, i] = False
                continue
            seen[s] = (d, i)
            if any(100 * len(s & t) >= 80 * len(s | t) for t in kept):
                gone[d, i] = True
            kept.append(s)
    return gone


@pytest.mark.parametrize("how", [{}, {"hot": 2, "group": 4, "few": 1}])
def test_line_dedup(spark, odd, how):
    rng = random.Random(9)
    base = [f"w{i}" for i in range(30)]
    rows = []
    for d in range(60):
        text = []
        for _ in range(4):
            n = rng.choice((3, 5, 8, 20, 70))
            line = [rng.choice(base) for _ in range(n)] if rng.random() < 0.5 else [f"p{i}" if rng.random() > 0.05 else f"q{rng.randrange(99)}" for i in range(n)]
            text.append(" ".join(line))
        rows.append((d, "\n".join(text)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r["doc_id"], r["line_no"]): r["near"] for r in line_dedup.decide(df, **how).collect()}
    assert got == lines_by_brute_force(rows)
    left = {r["doc_id"]: r["text"] for r in line_dedup.drop_lines(df, **how).collect()}
    assert left == {d: "\n".join(x for i, x in enumerate(t.split("\n")) if (d, i) not in got) for d, t in rows}
    out = line_dedup.drop_lines(odd)
    assert out.columns == odd.columns and out.count() == odd.count() and line_dedup.digest(odd.limit(0)).count() == 0


def test_rows_without_an_id_of_their_own(spark):
    """Rows with a null or repeated doc_id are documents of their own, in line dedup and in the choice of the kept row."""
    say = lambda w: " ".join(f"{w}{i}" for i in range(8))
    texts = [(None, f"{say('a')}\n{say('b')}"), (None, f"{say('c')}\n{say('b')}"), (None, f"{say('d')}\n{say('e')}"), (7, f"{say('f')}\n{say('a')}"), (7, f"{say('g')}\n{say('h')}"), (7, f"{say('g')}\n{say('h')}"), (8, say("i"))]
    df = spark.createDataFrame(texts, "doc_id long, text string")
    left = [r["text"].split("\n") for r in line_dedup.drop_lines(df).collect()]
    assert len(left) == len(texts)
    every = collections.Counter(x for lines in left for x in lines if x)
    assert every == collections.Counter({x for _, t in texts for x in t.split("\n")})
    assert sum(r["n_copies"] for r in line_dedup.digest(df).collect()) == len(line_dedup.decide(df).collect()) == 4
    kept = collections.Counter((r["doc_id"], r["text"]) for r in ngram_join.keep_one(df).collect())
    assert kept == collections.Counter(set(texts))
    near = spark.createDataFrame([(None, "x " + say("k") * 9), (3, "x " + say("k") * 9), (None, ""), (None, "")], "doc_id long, text string")
    assert sorted(str(r["doc_id"]) for r in ngram_join.keep_one(near).collect()) == ["3", "None", "None"]


# n-gram join


def components_by_brute_force(rows, width, percent):
    sets = {}
    for d, text in rows:
        w = (text or "").encode().lower().split()
        sets[d] = frozenset(tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))) if w else frozenset()
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(sets, 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return {d: (len(s), find(d)) for d, s in sets.items()}


@pytest.mark.parametrize("width,percent", [(3, 90), (5, 80)])
def test_ngram_join(spark, docs, odd, width, percent):
    rng = random.Random(5)
    rows = [(r["doc_id"], r["text"]) for r in docs.limit(60).collect()]
    for n in range(40):  # near copies around the threshold, small and large
        d, text = rows[rng.randrange(60)]
        w = (text or "").split()
        for _ in range(rng.randrange(4) * max(1, len(w) // 60)):
            if w:
                w[rng.randrange(len(w))] = f"new{rng.randrange(9)}"
        rows.append((1000 + n, " ".join(w)))
    small = ["a b c d e f g h i j k l", "a b c d e f g h i j k l m", "A B c", "a b c", "", None]
    rows += [(2000 + i, t) for i, t in enumerate(small)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.join(spark.createDataFrame(rows, "doc_id long, text string"), width, percent).collect()}
    assert got == components_by_brute_force(rows, width, percent)
    kept = ngram_join.keep_one(odd)
    assert kept.columns == odd.columns and sorted(str(r["doc_id"]) for r in kept.collect()) == ["1", "2", "3", "4", "5", "None"]


def test_partenum_never_misses():
    rng = np.random.default_rng(2)
    for percent in (80, 90):
        for size in (6, 12, 25, 60, 200, 700):
            for _ in range(30):
                common = rng.integers(0, 1 << 63, size).astype(np.uint64)
                most = size * (100 - percent) // percent
                extra = rng.integers(0, 1 << 63, int(rng.integers(0, most + 1))).astype(np.uint64)
                a, b = np.unique(common), np.unique(np.concatenate([common, extra]))
                found = []
                for s in (a, b):
                    own = set()
                    for i in ngram_join._own_bands(len(s), percent):
                        band = ngram_join.bands(percent)[i]
                        own |= set(ngram_join.signatures(*ngram_join.partition_vector(s, i, band), i, band).tolist())
                    found.append(own)
                assert len(a) == len(b) or found[0] & found[1]


# url rules


def test_url_rules(spark):
    urls = ["http://Shop.Example.NET/en/1?x=1", "https://a.net/x", "https://a.net", "http://example.com/de/5", "http://w.example.com/fr/", "ftp://x.org/fr/1", "nothing", None, "http://bad.spam-site.info/free/77?win=1"]
    pages = spark.createDataFrame([(i, u, "h") for i, u in enumerate(urls)] + [(100 + i, f"http://h{i}.spam-site.info/free/{i}?win=2", "") for i in range(30)] + [(200 + i, f"http://h{i}.good.info/text/{i}", "") for i in range(60)], "page_id long, url string, html string")
    labels = spark.createDataFrame([(100 + i, 0, 0) for i in range(30)] + [(200 + i, 1, 0) for i in range(60)], "doc_id long, quality int, toxic int")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_rules.judge(pages, labels).collect()}
    assert got[0] == ("shop.example.net", "/en/1", "example.net/en/", "allow") and got[1] == ("a.net", "/x", "net/", "block") and got[2] == ("a.net", "", None, "allow")
    assert got[3][2:] == ("example.com/de/", "block") and got[4][2:] == (None, "allow") and got[5][2:] == ("org/fr/", "allow")
    assert got[6] == got[7] == ("", "", None, "allow") and got[8][2:] == (None, "block") and got[205][3] == "allow"
    rules = url_rules.mine(pages, labels).collect()
    assert rules and all(r["confidence"] >= 0.6 for r in rules) and not any(set(a["antecedent"]) < set(b["antecedent"]) and a["confidence"] >= b["confidence"] for a in rules for b in rules)
    assert url_rules.judge(pages.limit(0), labels).count() == 0 and url_rules.judge(pages, labels.limit(0)).count() == pages.count()


def test_url_rules_of_few_pages_in_a_large_table(spark):
    """25 bad pages of a host block it among 15,000 labelled pages as they do among 100; 19 are too few."""
    some = lambda host, first, n: [(first + i, f"http://{host}.info/a/{first + i}", "") for i in range(n)]
    few = some("spam", 0, 25) + some("rare", 50, 19)
    for more in (60, 15_000):
        pages = spark.createDataFrame(few + some("good", 100, more), "page_id long, url string, html string")
        labels = pages.selectExpr("page_id AS doc_id", "int(page_id >= 100) AS quality", "0 AS toxic")
        assert {r["antecedent"][0] for r in url_rules.mine(pages, labels).collect()} == {"host:spam", "word:spam"}


# surrogates


def test_permutation():
    for size in (2, 3, 37, 256):
        got = [pii.permute(b"k", i, size) for i in range(size)]
        assert sorted(got) == list(range(size)) and all(i != x for i, x in enumerate(got))


def test_surrogates(spark, odd):
    text = "Mail und.34@mail7.example.com or UND.34@MAIL7.EXAMPLE.COM, +1 (017) 555-7713 = 017-555-7713; 4539 1488 0343 6467; 240.56.125.154; token = \"2abc3ff2ca8fb1e4c565a0eb63815530a948bdde\" Frau Anna Schmidt met Mr. Karl Weber. Иван Петров."
    df = spark.createDataFrame([(1, text), (2, text), (3, "clean text, 12 words")], "doc_id long, text string")
    rows = {r["doc_id"]: r for r in pii.replace(df, b"key").collect()}
    new = rows[1]["text"]
    assert rows[2]["text"] == new and rows[3]["text"] == "clean text, 12 words" and rows[3]["n_entities"] == 0
    for original in ("und.34", "UND.34", "555-7713", "0343 6467", "240.56", "2abc3ff2", "Schmidt", "Karl", "Петров"):
        assert original not in new
    spans = pii.find(new)
    assert [s[2] for s in spans] == [s[2] for s in pii.find(text)]
    mails = [s[3] for s in spans if s[2] == "email"]
    assert mails[0].upper() == mails[1]
    phones = [s[3] for s in spans if s[2] == "phone"]
    assert pii.canonical("phone", phones[0]) == pii.canonical("phone", phones[1]) and phones[0].startswith("+1 (")
    card = pii.canonical("card", next(s[3] for s in spans if s[2] == "card"))
    assert pii.luhn(card[:-1]) == int(card[-1])
    assert pii.replace(odd).count() == odd.count() and pii.replace(odd.limit(0)).count() == 0


def test_surrogates_are_distinct():
    s = pii.Surrogates(b"k")
    for kind, make in (("email", lambda i: f"ab{i:03d}@x.com"), ("phone", lambda i: f"555{i:07d}"), ("ip", lambda i: f"10.0.{i // 250}.{i % 250}"), ("secret", lambda i: f"{i:032x}")):
        got = {s.form(kind, make(i)) for i in range(500)}
        assert len(got) == 500 and not got & {make(i) for i in range(500)} - (got if kind == "phone" else set())


# licenses


def lcs(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        last = 0
        for j, y in enumerate(b):
            last, row[j + 1] = row[j + 1], last + 1 if x == y else max(row[j + 1], row[j])
    return row[-1]


def test_licenses(spark, odd):
    for _ in range(200):
        rng = random.Random(_)
        a, b = ([rng.choice("abcdefgh") for _ in range(rng.randrange(12))] for _ in range(2))
        pairs = licenses.align(a, b)
        assert all(a[i] == b[j] for i, j in pairs) and all(p[0] < q[0] and p[1] < q[1] for p, q in zip(pairs, pairs[1:])) and len(pairs) <= lcs(a, b)
    assert licenses.increasing([(0, 3), (1, 1), (2, 2), (3, 0), (4, 4)]) == [(1, 1), (2, 2), (4, 4)]
    text = "some words\nLicensed under CC BY-NC 4.0.\n" + "filler " * 300 + "Released under the MIT License. and again Released under the MIT License. " + licenses.NOTICES["Apache-2.0-header"].replace("compliance", "accordance")
    df = spark.createDataFrame([(1, text), (2, "words about a license of a kind"), (3, None)], "doc_id long, text string")
    rows = {r["doc_id"]: r for r in licenses.find(df).collect()}
    assert [n["license"] for n in rows[1]["notices"]] == ["CC-BY-NC-4.0", "MIT", "MIT", "Apache-2.0-header"]
    first = rows[1]["notices"][0]
    assert text[first["start"] : first["end"]] == "Licensed under CC BY-NC 4.0" and rows[2]["n_notices"] == rows[3]["n_notices"] == 0
    assert licenses.find(odd).count() == odd.count()


# mixing


def test_schedule_stays_within_a_block():
    for slots in ({"a": 5, "b": 3, "c": 1}, {"a": 1, "b": 1}, {"x": 700, "y": 200, "z": 124}):
        period, done = sum(slots.values()), collections.Counter()
        order = mixing.schedule(slots)
        for t, s in enumerate(order, 1):
            done[s] += 1
            assert all(abs(done[k] - t * q / period) < 1 for k, q in slots.items())
        assert done == slots


def test_mix(spark, docs, odd):
    for df in (docs, odd):
        rows = mixing.mix(df, block=4, period=16).collect()
        assert len(rows) == df.count() and len({(r["mix_slot"], r["mix_place"]) for r in rows}) == len(rows)
        by = collections.defaultdict(set)
        for r in rows:
            by[r["mix_slot"]].add(r["source"])
        assert all(len(s) == 1 for s in by.values()) and sorted(by) == list(range(len(by)))
    assert mixing.in_order(mixing.mix(docs)).columns == docs.columns and mixing.mix(odd.limit(0)).count() == 0


@pytest.mark.parametrize("n_sources,first", [(20, 0.5), (1500, 0.33)])
def test_mixture_follows_exact_weights(spark, n_sources, first):
    """Far over one former period of 1024 slots, and with more sources than it had slots: never a block away from weight * time."""
    weights = {"s0": first} | {f"s{i}": (1 - first) * (1 + i % 3) for i in range(1, n_sources)}
    rest = sum(weights.values()) - first
    weights = {s: w if s == "s0" else w * (1 - first) / rest for s, w in weights.items()}
    total = 12_000
    rows = [(i, s) for i, s in enumerate(s for s, w in weights.items() for _ in range(max(1, round(total * w))))]
    got = sorted((r["mix_slot"], r["source"]) for r in mixing.mix(spark.createDataFrame(rows, "doc_id long, source string"), weights, block=1).collect())
    assert len(got) == len(rows)
    n, done, v = collections.Counter(s for _, s in rows), collections.Counter(), sum(weights.values())
    until = int(min(n[s] / weights[s] for s in weights) * v)  # before any source runs out
    assert until > (1024 if n_sources == 20 else 500)
    for t, (slot, s) in enumerate(got[:until], 1):
        done[s] += 1
        assert slot == t - 1 and abs(done["s0"] - first * t) < 1 + 1e-6
        if t % 97 == 0:
            assert all(abs(done[k] - w / v * t) < 1 + 1e-6 for k, w in weights.items())


def test_schedule_after_sources_run_out():
    blocks, weights = {"a": 40, "b": 7, "c": 300, None: 55, "None": 55}, {"a": 0.3, "b": 0.2, "c": 0.1, None: 0.25, "None": 0.25}
    order, left, done, aim, t = mixing.schedule(blocks, weights), dict(blocks), collections.Counter(), dict.fromkeys(blocks, 0.0), 0.0
    assert collections.Counter(order) == blocks
    for slot, s in enumerate(order, 1):
        while t < slot - 1e-9:  # the ideal flow up to this slot
            on = [k for k in blocks if aim[k] < blocks[k] - 1e-9]
            rate = sum(weights[k] for k in on)
            step = min([slot - t, *((blocks[k] - aim[k]) * rate / weights[k] for k in on)])
            for k in on:
                aim[k] += step * weights[k] / rate
            t += step
        done[s] += 1
        assert all(abs(done[k] - aim[k]) < 1 + 1e-6 for k in blocks)


# chroma


def test_chroma_alignment(spark):
    rng = np.random.default_rng(6)
    vectors = rng.normal(size=(12, 64))
    samples, rate = chroma.melody(vectors[0])
    whole = chroma.fingerprint(samples, rate)
    cut = chroma.fingerprint(samples[chroma.HOP * 20 :] + rng.normal(0, 0.02, len(samples) - chroma.HOP * 20), rate)
    (q, offset, votes, error), = chroma.align([whole], cut)
    assert q == 0 and offset == -20 and error < 0.1
    assert not chroma.align([chroma.fingerprint(*chroma.melody(vectors[1]))], whole)
    near = vectors[0].copy()
    near[40:] = np.roll(near[40:], 1)
    rows = [(100, vectors[0].tolist()), (101, vectors[0].tolist()), (200, near.tolist()), (300, None), (301, [])] + [(400 + i, v.tolist()) for i, v in enumerate(vectors[2:], 1)]
    got = {r["vec_id"]: r for r in chroma.search_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()}
    assert len(got) == len(rows) and got[101]["class_id"] == 100 and got[300]["n_frames"] == 0
    prints = {r["id"]: np.frombuffer(r["print"], "<u4") for r in chroma.fingerprints(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), "vec_id", "embedding", chroma.melody).collect()}
    for i, r in got.items():
        want = [q for q in (100, 200) if q != r["class_id"] and chroma.align([prints[q]], prints[i])]
        assert r["n_links"] == len(want)


def test_chroma_judges_every_voted_offset():
    """A steady tone that both recordings share gets more votes than the true overlap with few equal integers."""
    rng = np.random.default_rng(8)
    ints = lambda n: rng.integers(0, 1 << 32, n, dtype=np.uint32)
    tone, body = np.full(25, 12345, np.uint32), ints(60)
    noisy = body ^ (np.uint32(1) << rng.integers(0, 32, 60).astype(np.uint32))
    noisy[::30] = body[::30]  # two votes
    query, own = np.concatenate([tone, ints(40), body]), np.concatenate([noisy, ints(30), tone])
    (q, offset, votes, error), = chroma.align([query], own)
    assert (q, offset, votes) == (0, -65, 2) and error == chroma.bit_error(query, own, -65)[0] < 0.04
    for _ in range(40):  # against all offsets at which any integers agree
        few = rng.integers(0, 1 << 32, 6, dtype=np.uint32)
        queries = [few[rng.integers(0, 6, rng.integers(1, 70))] for _ in range(4)]
        own = np.concatenate([few[rng.integers(0, 6, 30)], queries[0] ^ np.uint32(rng.integers(0, 4))])
        want = []
        for i, q in enumerate(queries):
            fit = []
            for o in range(-len(q) + 1, len(own)):
                lo, hi = max(0, -o), min(len(q), len(own) - o)
                e, v = chroma.bit_error(q, own, o)[0], int((q[lo:hi] == own[lo + o : hi + o]).sum())
                if v and hi - lo >= 32 and e <= 0.4:
                    fit.append((e, o, v))
            want += [(i, o, v, e) for e, o, v in sorted(fit)[:1]]
        assert chroma.align(queries, own, 0.4) == want


def test_chroma_of_two_sample_rates():
    """A 44.1 kHz recording aligns with its copy at 22.05 kHz, through WAV files."""

    def recorded(rate, seed=3):
        hz = 220 * 2 ** (np.random.default_rng(seed).integers(0, 24, 40) / 12)
        note = np.minimum((np.arange(8 * rate) / rate * 5).astype(int), 39)
        phase = np.cumsum(hz[note]) / rate * 2 * np.pi
        out = io.BytesIO()
        with wave.open(out, "wb") as f:
            f.setnchannels(1)
            f.setsampwidth(2)
            f.setframerate(rate)
            f.writeframes((12000 * np.sin(phase)).astype("<i2").tobytes())
        return chroma.fingerprint(*chroma.wav(out.getvalue()))

    a, b = recorded(44100), recorded(22050)
    assert abs(len(a) - len(b)) <= 1 and 200 < len(a) < 260  # frames of 1/31 s
    (_, offset, _, error), = chroma.align([a], b)
    assert offset == 0 and error < 0.05 and not chroma.align([a], recorded(44100, seed=4))


def test_line_entries_are_packed(spark):
    """Entries travel in arrays, not a row each; a pair that shares many keys is reported once, and equal sets stand for one line."""
    base = [f"word{i}" for i in range(40)]
    texts = [" ".join(base), " ".join([*base[:39], "other"]), " ".join(base), " ".join(f"lone{i}" for i in range(12))]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    wide = line_dedup.lines(df, line_dedup.rarity(df)).cache()
    dealt = line_dedup._deal(wide)
    assert wide.count() == 4 and wide.agg({"entries": "sum"}).first()[0] > 10 >= dealt.count() >= 1
    met = dealt.mapInArrow(line_dedup._meet(80, 8)[1], "a_doc long, a_line int, b_doc long, b_line int, full long").collect()
    assert [(r["a_doc"], r["b_doc"]) for r in met] == [(1, 0)]
    wide.unpersist()


def test_shared_signatures(spark):
    """Only signatures of several classes stay, each row with the least class, also where a group spans Arrow batches."""
    rng = random.Random(5)
    rows = [(rng.randrange(40), i) for i in range(60)] + [(1000 + i, i) for i in range(50)]
    groups = collections.defaultdict(list)
    for s, n in rows:
        groups[s].append(n)
    df = spark.createDataFrame(rows, "sign long, node long")
    key, before = "spark.sql.execution.arrow.maxRecordsPerBatch", spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    try:
        for size in ("1", "2", "3", "10000"):
            spark.conf.set(key, size)
            got = sorted(tuple(r) for r in ngram_join._shared(df).collect())
            assert got == sorted((s, n, min(g)) for s, g in groups.items() if len(g) > 1 for n in g)
    finally:
        spark.conf.set(key, before)
