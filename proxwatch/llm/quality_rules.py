"""Quality rules as a bitmask ledger.

Every rule is evaluated once per document. The ledger keeps the measurements and one
failure bit per rule; a policy is a named mask of bits, so a new policy version or an
ablation ("what if rule r were dropped?") reads bits and never the texts again.

All of it is DataFrame expressions: no Python runs on the executors.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, words


@dataclass(frozen=True)
class Rule:
    """A document fails the rule where the SQL predicate over the measurements is true."""

    bit: int
    name: str
    fails: str


#: Integer arithmetic only, so that any engine agrees on every border case.
RULES = (
    Rule(0, "few_words", "n_words < 50"),
    Rule(1, "repeated_windows", "100 * n_repeat_words > 50 * n_words"),
    Rule(2, "symbols", "10 * n_symbols > n_words"),
    Rule(3, "duplicate_lines", "n_dup_lines > 3 AND 10 * n_dup_lines > 3 * n_lines"),
    Rule(4, "short_words", "word_chars < 2 * n_words"),
    Rule(5, "long_words", "word_chars > 20 * n_words"),
    Rule(6, "capitals", "2 * n_capitals > word_chars"),
    Rule(7, "few_letters", "2 * n_letters < word_chars"),
    Rule(8, "many_words", "n_words > 1000000"),
    Rule(9, "bullet_lines", "10 * n_bullet_lines > 9 * n_lines"),
    Rule(10, "ellipsis_lines", "10 * n_ellipsis_lines > 3 * n_lines"),
)
BITS = {r.name: 1 << r.bit for r in RULES}
BASE = BITS["few_words"] | BITS["repeated_windows"]


def mask(*names: str) -> int:
    return sum(BITS[n] for n in names)


#: Versioned policies: a document is kept if it fails none of the policy's rules.
POLICIES = {
    "base": BASE,
    "v1": mask("few_words", "repeated_windows", "symbols", "duplicate_lines", "capitals", "few_letters"),
    "v2": sum(BITS.values()),
}
DEFAULT_POLICY = "v2"

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_capitals", "n_letters", "n_bullet_lines", "n_ellipsis_lines")


def measure(docs: DataFrame, text: str = "text") -> DataFrame:
    """Add the measurements (long) to every row; a null text counts as empty, and a text of any length is read whole.

    A column of docs with a measurement's name, in any case, gives way to it; all others pass through.

    n_repeat_words: windows of three words are hashed; only a text whose hashes repeat pays for
    an exact comparison of its windows, sorted as strings, and the covered words are the
    union of the repeated windows, counted from the gaps between sorted positions.
    """
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    taken = {*MEASURES, "fail_bits"}
    kept = [F.col(f"`{c}`") for c in docs.columns if c.lower() not in taken]
    held = [F.struct(*kept).alias("held")] if kept else []
    df = docs.select(
        *held,
        words(F.col(f"`{text}`")).alias("_w"),
        F.filter(F.split(body, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")).alias("_lines"),
        _left(body, "[^#*$%&|<>]+").alias("n_symbols"),
        _left(body, r"[^\p{Lu}]+").alias("n_capitals"),
        _left(body, r"[^\p{L}]+").alias("n_letters"),
    )
    df = df.select(
        "*",
        F.size("_w").cast("long").alias("n_words"),
        F.length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        F.size("_lines").cast("long").alias("n_lines"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        F.size(F.filter("_lines", lambda x: x.rlike(r"^[\x20\x09-\x0D]*[•*\-][\x20\x09-\x0D]"))).cast("long").alias("n_bullet_lines"),
        F.size(F.filter("_lines", lambda x: x.rlike(r"(\.\.\.|…)[\x20\x09-\x0D]*$"))).cast("long").alias("n_ellipsis_lines"),
        _windows(lambda i: F.xxhash64(F.col("_w")[i], F.col("_w")[i + 1], F.col("_w")[i + 2]), "bigint").alias("_h"),
    )
    repeats = F.size(F.array_distinct("_h")) < F.size("_h")
    df = df.withColumn(
        "_sorted",
        F.when(repeats, F.sort_array(_windows(lambda i: F.struct(F.concat_ws(" ", F.col("_w")[i], F.col("_w")[i + 1], F.col("_w")[i + 2]).alias("g"), i.alias("i")), "struct<g:string,i:int>"))),
    )
    at = lambda j: F.get("_sorted", j)
    same = lambda j, k: F.coalesce(at(j)["g"] == at(k)["g"], F.lit(False))
    df = df.withColumn(
        "_at",
        F.sort_array(F.filter(F.transform("_sorted", lambda x, j: F.when(same(j - 1, j) | same(j, j + 1), x["i"])), lambda i: i.isNotNull())),
    )
    steps = F.transform("_at", lambda i, j: F.least(F.lit(3), F.coalesce(F.get("_at", j + 1) - i, F.lit(3))))
    df = df.withColumn("n_repeat_words", F.coalesce(F.aggregate(steps, F.lit(0), lambda s, x: s + x), F.lit(0)).cast("long"))
    return df.select(*(["held.*"] if kept else []), *MEASURES)


def _left(body: Column, others: str) -> Column:
    return F.length(F.regexp_replace(body, others, "")).cast("long")


def _windows(make, kind: str) -> Column:
    n = F.size("_w")
    return F.when(n >= 3, F.transform(F.sequence(F.lit(0), n - 3), make)).otherwise(F.array().cast(f"array<{kind}>"))


def ledger(docs: DataFrame, text: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """docs + the measurements + fail_bits (long): bit r is set where rule r fails.

    Null or empty text: no words, so few_words fails. Repeated rows are judged alike, one by one.
    Input columns that have a measurement's name or are called fail_bits, in any case, are replaced; all others pass through.
    """
    return _flagged(docs, text, rules)


def _flagged(docs: DataFrame, text: str, rules: tuple[Rule, ...]) -> DataFrame:
    bits = F.lit(0).cast("long")
    for r in rules:
        bits = bits + F.when(F.expr(r.fails), F.lit(1 << r.bit)).otherwise(F.lit(0)).cast("long")
    done = measure(docs, text).withColumn("fail_bits", bits)
    # A one-element explode keeps later filters above: pushed down, they would measure every text once per rule.
    return done.select(F.explode(F.array(F.struct(*[F.col(f"`{c}`") for c in done.columns]))).alias("whole")).select("whole.*")


def verdict(bits: Column, policy: str | int = DEFAULT_POLICY) -> Column:
    """True where the document fails no rule of the policy."""
    return bits.bitwiseAND(F.lit(POLICIES.get(policy, policy)).cast("long")) == 0


def apply_policy(docs: DataFrame, policy: str | int = DEFAULT_POLICY, text: str = "text") -> DataFrame:
    """The documents that the policy keeps, with their own columns and whole texts."""
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("all_columns"), F.col(f"`{text}`").alias("text"))
    return _flagged(whole, "text", RULES).filter(verdict(F.col("fail_bits"), policy)).select("all_columns.*")


def patterns(ledger_df: DataFrame, *by: str) -> DataFrame:
    """Documents and words per distinct failure pattern: at most 2^rules rows per group, from one partial aggregation."""
    return ledger_df.groupBy(*by, "fail_bits").agg(F.count(F.lit(1)).alias("n_docs"), F.sum("n_words").alias("n_words"))


def summary(ledger_df: DataFrame, *by: str) -> DataFrame:
    """Per group: bits that any document fails, bits that all fail, and documents per rule, by bitwise aggregation."""
    per_rule = [F.sum(F.bit_get("fail_bits", F.lit(r.bit)).cast("long")).alias(f"fails_{r.name}") for r in RULES]
    return ledger_df.groupBy(*by).agg(F.count(F.lit(1)).alias("n_docs"), F.bit_or("fail_bits").alias("any_bits"), F.bit_and("fail_bits").alias("all_bits"), *per_rule)


def ablations(pattern_df: DataFrame, policy: str | int = DEFAULT_POLICY) -> DataFrame:
    """Per rule of the policy: documents it rejects, those it alone rejects, and documents kept with and without it.

    Works on the pattern counts, so each further policy or ablation costs no pass over the documents.
    """
    whole = POLICIES.get(policy, policy)
    own = [r for r in RULES if whole >> r.bit & 1]
    rules = F.explode(F.array(*[F.struct(F.lit(r.name).alias("rule"), F.lit(1 << r.bit).cast("long").alias("bit")) for r in own])).alias("r")
    seen = F.col("fail_bits").bitwiseAND(F.lit(whole).cast("long"))
    total = lambda cond: F.coalesce(F.sum(F.when(cond, F.col("n_docs"))), F.lit(0)).alias
    rest = F.col("seen").bitwiseAND(F.bitwise_not(F.col("r.bit")))
    return (
        pattern_df.select("n_docs", seen.alias("seen"), rules)
        .groupBy(F.col("r.rule").alias("rule"))
        .agg(
            total(F.col("seen").bitwiseAND(F.col("r.bit")) != 0)("n_fails"),
            total((F.col("seen") != 0) & (rest == 0))("n_only_this"),
            total(F.col("seen") == 0)("n_kept"),
            total(rest == 0)("n_kept_without"),
        )
    )


def judge(docs: DataFrame, policy: str | int = DEFAULT_POLICY) -> DataFrame:
    """The query's digest: measurements, base verdict and the policy's verdict per document."""
    failed = F.col("fail_bits").bitwiseAND(F.lit(BASE).cast("long")) != 0
    return ledger(docs.select("doc_id", "text")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & verdict(F.col("fail_bits"), policy)).alias("kept"), "fail_bits"
    )


_TEXT = "coalesce(text, '')"
_CASES = " + ".join(f"CASE WHEN {r.fails} THEN {1 << r.bit} ELSE 0 END" for r in RULES)
_WORD = r"[^\x20\x09-\x0D]"
SQL_MEASURES = rf"""
w AS (SELECT doc_id, {_TEXT} AS body, regexp_extract_all({_TEXT}, '{_WORD}+') AS ws,
  list_filter(string_split({_TEXT}, chr(10)), lambda x: regexp_matches(x, '{_WORD}')) AS ls FROM documents),
g AS (SELECT doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS gram FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM w)),
twice AS (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, gram) AS c FROM g) WHERE c > 1),
rep AS (SELECT doc_id, count(DISTINCT p) AS n FROM twice GROUP BY doc_id),
m AS (SELECT w.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(length(array_to_string(ws, '')) AS BIGINT) AS word_chars,
  CAST(length(regexp_replace(body, '[^#*$%&|<>]+', '', 'g')) AS BIGINT) AS n_symbols,
  CAST(length(regexp_replace(body, '[^\p{{Lu}}]+', '', 'g')) AS BIGINT) AS n_capitals,
  CAST(length(regexp_replace(body, '[^\p{{L}}]+', '', 'g')) AS BIGINT) AS n_letters,
  CAST(len(ls) AS BIGINT) AS n_lines, CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines,
  CAST(len(list_filter(ls, lambda x: regexp_matches(x, '^[\x20\x09-\x0D]*[•*\-][\x20\x09-\x0D]'))) AS BIGINT) AS n_bullet_lines,
  CAST(len(list_filter(ls, lambda x: regexp_matches(x, '(\.\.\.|…)[\x20\x09-\x0D]*$'))) AS BIGINT) AS n_ellipsis_lines,
  coalesce(rep.n, 0) AS n_repeat_words FROM w LEFT JOIN rep ON rep.doc_id = w.doc_id),
f AS (SELECT *, CAST({_CASES} AS BIGINT) AS fail_bits FROM m)
"""
ORACLE = f"""WITH {SQL_MEASURES}
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (fail_bits & {BASE}) <> 0 AS base_failed,
  (fail_bits & {BASE}) = 0 AND (fail_bits & {POLICIES[DEFAULT_POLICY]}) = 0 AS kept, fail_bits FROM f"""
