"""The operators' queries and the pipeline against brute force; clashing columns, huge entities, and executors without the package."""

import collections
import itertools
import os
import random
import subprocess
import sys
import zlib

import duckdb
import numpy as np
import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from proxwatch.llm import language_id, licenses, line_dedup, mixing, ngram_join, pii, quality_rules, queries, url_rules

from test_operators import components_by_brute_force, lines_by_brute_force

TOKENIZER = _tokenizer_assets.path("word_bpe_49k.json")


@pytest.fixture(scope="module")
def docs(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


# language id


def path_sums(scores, moves, start):
    """(log of the sum over all label paths, expected moves) of one sequence, path by path."""
    n, k = scores.shape
    total, expected = 0.0, np.zeros((k, k))
    for path in itertools.product(range(k), repeat=n):
        p = np.exp(start[path[0]] + sum(scores[i, y] for i, y in enumerate(path)) + sum(moves[a, b] for a, b in zip(path, path[1:])))
        total += p
        for a, b in zip(path, path[1:]):
            expected[a, b] += p
    return np.log(total), expected / total


def test_expected_moves_by_enumeration_and_finite_differences():
    rng = np.random.default_rng(5)
    lengths, k = np.array([4, 3, 1]), 3
    scores, moves, start = rng.normal(size=(8, k)) * 2, rng.normal(size=(k, k)) * 2, rng.normal(size=k)
    got = np.zeros((k, k))
    language_id.forward_backward(scores, lengths, moves, start, got)
    parts = np.split(scores, np.cumsum(lengths)[:-1])
    assert np.allclose(got, sum(path_sums(s, moves, start)[1] for s in parts))
    for a, b in itertools.product(range(k), repeat=2):  # the derivative of the log likelihood's normaliser
        step = np.zeros((k, k))
        step[a, b] = 1e-5
        slope = sum(path_sums(s, moves + step, start)[0] - path_sums(s, moves - step, start)[0] for s in parts) / 2e-5
        assert abs(slope - got[a, b]) < 1e-6


def test_language_labels_by_one_sequence_at_a_time(docs):
    how = language_id.Settings(docs_per_language=20, rounds=10)
    model = language_id.fit(language_id.sample(docs, how), how)
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language_id.label(docs, model).collect()}
    for r in docs.limit(60).collect():
        ws = [w.lower() for w in language_id.WORD.findall(r["text"] or "")]
        if not ws:
            assert got[r["doc_id"]] == ("und", 0.0)
            continue
        emit = model.emissions(ws).astype(float)
        alpha, beta = np.zeros_like(emit), np.zeros_like(emit)
        add = lambda m, axis: np.log(np.exp(m - m.max(axis, keepdims=True)).sum(axis)) + m.max(axis)
        for t in range(len(ws)):
            alpha[t] = emit[t] + (model.start if t == 0 else add(alpha[t - 1][:, None] + model.moves, 0))
        for t in range(len(ws) - 2, -1, -1):
            beta[t] = add(model.moves + (emit[t + 1] + beta[t + 1])[None], 1)
        post = np.exp(alpha + beta - add(alpha + beta, 1)[:, None]).mean(0)
        lang, score = got[r["doc_id"]]
        assert abs(score - post.max()) < 2e-3 and post[model.languages.index(lang)] > post.max() - 2e-3


def test_language_spans_count_in_the_text(spark, docs):
    how = language_id.Settings(docs_per_language=20, rounds=5)
    model = language_id.fit(language_id.sample(docs, how), how)
    text = "İİİ the and of that it was — der und die nicht ein, İİ"
    row = language_id.label(spark.createDataFrame([(1, text)], "doc_id long, text string"), model, spans=True).first()
    assert row["spans"][0]["start"] == 0 and row["spans"][-1]["end"] == len(text)


# url rules


def test_mined_rules_by_enumeration(spark):
    rng = random.Random(3)
    rows = []
    for i in range(400):
        host, word = rng.choice(["ads.shop", "news.shop", "ads.org"]), rng.choice(["win", "read"])
        bad = rng.random() < (0.95 if host.startswith("ads") and word == "win" else 0.1)
        rows.append((i, f"http://{host}/{word}", 0 if bad else 1))
    pages = spark.createDataFrame([r[:2] for r in rows], "page_id long, url string")
    labels = spark.createDataFrame([(i, q, 0) for i, _, q in rows], "doc_id long, quality int, toxic int")
    host, path = url_rules.parts(F.col("url"))
    sets = {r["page_id"]: frozenset(r["t"]) for r in pages.select("page_id", url_rules.tokens(F.col("url"), host, path).alias("t")).collect()}
    count, bad = collections.Counter(), collections.Counter()
    for i, _, q in rows:
        for n in range(1, len(sets[i]) + 1):
            for items in itertools.combinations(sorted(sets[i]), n):
                count[items] += 1
                bad[items] += q == 0
    sure = {s: bad[s] / count[s] for s in count if bad[s] >= 20 and bad[s] / count[s] >= 0.6}
    short = {s: c for s, c in sure.items() if not any(t in sure and sure[t] >= c for n in range(1, len(s)) for t in itertools.combinations(s, n))}
    got = {tuple(r["antecedent"]): r["confidence"] for r in url_rules.mine(pages, labels).collect()}
    assert got.keys() == short.keys() and all(abs(got[s] - c) < 1e-9 for s, c in short.items())
    verdicts = {r["page_id"]: r["verdict"] for r in url_rules.judge(pages, labels).collect()}
    assert all((v == "block") == any(set(s) <= sets[i] for s in short) for i, v in verdicts.items() if not rows[i][1].startswith("http://ads.org"))


# surrogates


def test_surrogates_of_huge_and_foreign_entities(spark):
    big = ["token=" + "ab1Zq" * 40_000, "key a1b2" * 9_000, "x" * 9_000 + "@foo.com"]
    odd = ["用户@例子.com", "łukasz@x.pl", "пример@почта.рф is no top level, a@b.cz is", "Herr Łukasz Żółć", "password: ******"]
    texts = dict(enumerate(big + odd))
    rows = {r["doc_id"]: r for r in pii.replace(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), b"k").collect()}
    assert all(len(rows[i]["text"]) == len(texts[i]) and (rows[i]["text"] != texts[i]) == bool(rows[i]["n_entities"]) for i in range(3))
    for i in range(3, 8):
        for a, b, _, mention, _ in pii.find(texts[i]):
            assert mention not in rows[i]["text"] and not any(c in rows[i]["text"] for c in mention if not c.isascii() and c.isalpha() and ord(c) > 0x2000)
    assert rows[7]["n_entities"] == 0 and rows[6]["n_entities"] == 1
    with pytest.raises(TypeError):
        pii.replace(spark.createDataFrame([], "doc_id long, text string"))


def test_surrogates_are_coreferent_and_valid():
    s = pii.Surrogates(b"k")
    new = s.rewrite("Dr. Kim Lee and Ms Kim Lee; Mr. John Smith, then Mr. Smith and Mr. John.")[0]
    a, b = new.split(";")
    assert a[4 : a.index(" and")] == a[a.index("Ms ") + 3 :]
    full = b[len(" Mr. ") :].split(",")[0].split()
    assert b.endswith(f"Mr. {full[1]} and Mr. {full[0]}.")
    for number in ("GB82WEST12345698765432", "DE89370400440532013000"):
        assert pii.iban_check(number[:2], number[4:]) == int(number[2:4])
        got = s.mention("iban", number)
        assert got != number and got[:2] == number[:2] and pii.iban_check(got[:2], got[4:]) == int(got[2:4])
    wrong = s.mention("iban", "GB83WEST12345698765432")
    assert pii.iban_check(wrong[:2], wrong[4:]) != int(wrong[2:4])


def test_surrogate_query_by_one_text_at_a_time(spark, sf_dir, docs):
    got = {r["doc_id"]: (r["text"], r["n_entities"]) for r in queries.op7_pii_surrogates(spark, sf_dir).collect()}
    s, forms = pii.Surrogates(queries.SAMPLE_KEY), collections.defaultdict(dict)
    for r in docs.collect():
        text, out, at = r["text"], [], 0
        spans = pii.find(text) if text else []
        for a, b, kind, mention, _ in spans:
            new = s.mention(kind, mention)
            forms[kind][pii.canonical(kind, mention)] = pii.canonical(kind, new)
            assert new != mention and pii.canonical(kind, new) != pii.canonical(kind, mention)
            out += [text[at:a], new]
            at = b
        assert got[r["doc_id"]] == (None if text is None else "".join([*out, text[at:]]), len(spans))
    assert forms and all(len(set(f.values())) == len(f) for f in forms.values())
    names = [f"{a} {b}son" for a in ("John", "James", "Mary", "Kim", "Bo") for b in ("Ander", "Jack", "Jons", "Olaf", "Nel")]
    assert len({s.form("person", n) for n in names}) == len(names)


# licenses


def test_license_scan_by_every_window():
    rng = random.Random(2)
    wanted = licenses.templates()
    every = licenses.NOTICES | licenses.TEXTS
    for _ in range(30):
        planted = [rng.choice(sorted(every)) for _ in range(rng.randrange(3))]
        filler = lambda: " ".join(rng.choice(("alpha", "license", "the", "work", "of")) for _ in range(rng.randrange(5, 60)))
        text = filler()
        for name in planted:
            text += ". " + every[name] + " " + filler()
        found = []
        ws = licenses.words(text)
        for t in wanted:
            n = len(t.words)
            best = max((len(licenses.align(ws[i : i + 2 * n], t.words)) for i in range(len(ws))), default=0)
            if 100 * best >= licenses.COVERAGE * n:
                found.append(t.name)
        got = licenses.scan(text, wanted)
        assert {g[0] for g in got} <= set(found)
        for name in planted:  # a whole notice is found under its own name or a longer one that overlaps it
            at = text.index(every[name])
            assert any(a <= at + 40 and b >= at + len(every[name]) - 40 or (a < at + len(every[name]) and at < b) for _, _, _, a, b in got)


# clashing columns, repeated ids


def test_clashing_columns(spark, docs):
    names = ["_rank", "MIX_SLOT", "mix_place", "_shift", "_salt", "rank", "row", "removed", "_gone", "_doc", "N_WORDS", "fail_bits", "_w", "_lines", "held", "node", "sign", "key", "c0"]
    wide = docs.limit(40).withColumns({n: F.lit(n) for n in names})
    for out in (line_dedup.drop_lines(wide), ngram_join.keep_one(wide), mixing.in_order(mixing.mix(wide)), quality_rules.apply_policy(wide)):
        assert out.columns == wide.columns
        rows = out.collect()
        assert rows and all(r[n] == n for r in rows for n in names)
    ledger = quality_rules.ledger(wide)
    assert [c.lower() for c in ledger.columns].count("n_words") == 1 and {"_w", "_lines", "held", "node"} <= set(ledger.columns)
    mixed = mixing.mix(wide)
    assert mixed.columns[-2:] == ["_mix_slot", "_mix_place"] and mixed.count() == 40


def test_join_of_repeated_rows(spark):
    text = " ".join(f"w{i}" for i in range(40))
    rows = [(1, text), (1, text), (2, text + " more"), (None, text), (3, "other words that stand alone here")]
    got = collections.Counter((r["doc_id"], r["component_id"]) for r in ngram_join.join(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == {(1, 1): 2, (2, 1): 1, (None, 1): 1, (3, 3): 1}


def test_executors_need_no_package(tmp_path):
    """The operators run where only the driver can import them."""
    code = """
import sys
sys.path.insert(0, sys.argv[1])
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local-cluster[1,1,1024]").config("spark.checkpoint.dir", sys.argv[2]).config("spark.sql.shuffle.partitions", "2").config("spark.ui.enabled", "false").getOrCreate()
from proxwatch.llm import line_dedup, ngram_join
text = " ".join(f"w{i}" for i in range(40))
df = spark.createDataFrame([(1, text), (2, text + " more"), (3, "some other words stand here")], "doc_id long, text string")
assert {r["doc_id"]: r["component_id"] for r in ngram_join.join(df).collect()} == {1: 1, 2: 1, 3: 3}
assert line_dedup.digest(df).count() == 3
print("done")
"""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    repo = os.path.dirname(os.path.abspath(corpus_pipeline.__file__))
    done = subprocess.run([sys.executable, "-c", code, repo, str(tmp_path / "shared")], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=600)
    assert done.stdout.strip().endswith("done"), done.stderr[-2000:]


# the pipeline


def test_pipeline_by_brute_force(spark, sf_dir, docs):
    con = duckdb.connect()
    con.register("documents", docs.toPandas())
    keep = {r[0] for r in con.sql(f"SELECT doc_id FROM (WITH {quality_rules.SQL_MEASURES} SELECT doc_id, fail_bits FROM f) WHERE fail_bits & {quality_rules.POLICIES[quality_rules.DEFAULT_POLICY]} = 0").fetchall()}
    rows = sorted((r["doc_id"], r["text"]) for r in docs.collect() if r["doc_id"] in keep)
    gone = lines_by_brute_force(rows)
    rows = [(d, "\n".join(x for i, x in enumerate(t.split("\n")) if (d, i) not in gone)) for d, t in rows]
    component = components_by_brute_force(rows, 5, 80)
    rows = [(d, t) for d, t in rows if component[d][1] == d]
    encode, want = Tokenizer.from_file(TOKENIZER), collections.Counter()
    for d, t in rows:
        ids = np.array([*encode.encode(t, add_special_tokens=False).ids, 0], "<u4")
        for piece, at in enumerate(range(0, len(ids), 2048)):
            part = ids[at : at + 2048]
            want[d, piece, at, len(part), zlib.crc32(part.tobytes())] += 1
    got = corpus_pipeline.run(spark, sf_dir).collect()
    assert collections.Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == want
    fill = collections.defaultdict(list)
    for r in got:
        fill[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in fill.values():
        parts.sort()
        assert parts[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(parts, parts[1:])) and sum(parts[-1]) <= 2048
    assert len(fill) <= -(-sum(r["length"] for r in got) // 2048) + 1
