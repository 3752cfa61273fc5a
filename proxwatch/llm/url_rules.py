"""URL filtering by association rules, beside explicit host and path rules.

FP-growth mines combinations of URL tokens together with the label of labelled pages. Rules whose
consequent is the bad label stay if support and confidence suffice and no shorter rule is as
confident. They match by an inverted index: each rule is filed under its rarest token.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, settle

BAD = "label=block"


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path

    def fits(self, host: Column, path: Column) -> Column:
        return ((host == self.host) | host.endswith(f".{self.host}")) & path.startswith(self.path)


#: Fixed values of the contract.
RULES = (Rule("block", "net", "/"), Rule("allow", "example.net", "/en/"), Rule("block", "example.com", "/de/"), Rule("allow", "org", "/fr/"))


def parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty where the url is null or has no ``://``."""
    cut = F.instr(url, "://")
    rest = F.when(F.coalesce(cut, F.lit(0)) > 0, F.substring(url, cut + 3, F.length(url))).otherwise("")
    return ascii_lower(F.regexp_extract(rest, "^([^/?#]*)", 1)), F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def tokens(url: Column, host: Column, path: Column) -> Column:
    """Sorted distinct tokens of a url: scheme, host labels and their parts, path segments, ending and query keys; digit runs become one sign."""
    plain = lambda c: F.regexp_replace(F.lower(c), "[0-9]+", "#")
    scheme = F.array(F.concat(F.lit("scheme:"), ascii_lower(F.regexp_extract(F.coalesce(url, F.lit("")), "^([A-Za-z]*)://", 1))))
    labels = F.transform(F.split(plain(host), r"\."), lambda x: F.concat(F.lit("host:"), x))
    bits = F.transform(F.split(plain(host), r"[.\-]"), lambda x: F.concat(F.lit("word:"), x))
    segments = F.transform(F.split(plain(path), "/"), lambda x: F.concat(F.lit("path:"), x))
    ending = F.array(F.concat(F.lit("end:"), F.regexp_extract(path, r"\.([A-Za-z0-9]{1,5})$", 1)))
    keys = F.transform(F.split(plain(F.regexp_extract(F.coalesce(url, F.lit("")), r"\?([^#]*)", 1)), "&"), lambda x: F.concat(F.lit("query:"), F.regexp_extract(x, "^([^=]*)", 1)))
    every = F.concat(scheme, labels, bits, segments, ending, keys)
    return F.sort_array(F.array_distinct(F.filter(every, lambda x: ~x.endswith(":"))))


def mine(pages: DataFrame, labels: DataFrame, min_confidence: float = 0.6, min_pages: int = 20) -> DataFrame:
    """rule_id, antecedent, confidence, support of the pruned rules that end in the bad label.

    Learns from every labelled page (page_id equals the label's doc_id; quality 0 or toxic 1 is bad).
    Support is min_pages bad pages, whatever the size of the table; a token on fewer bad pages is in no such rule, so only the
    others are mined. Labels without a page, and pages without one, add nothing.
    """
    host, path = parts(F.col("url"))
    judged = labels.groupBy("doc_id").agg(F.max(((F.col("quality") == 0) | (F.col("toxic") == 1)).cast("int")).alias("bad"))
    joined = pages.select(F.col("page_id").alias("doc_id"), tokens(F.col("url"), host, path).alias("tokens")).join(judged, "doc_id").filter("size(tokens) > 0 and bad is not null")
    joined = settle(joined.withColumn("page", F.monotonically_increasing_id()))
    total = joined.count()
    often = joined.filter("bad = 1").select(F.explode("tokens").alias("token")).groupBy("token").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= min_pages)
    spread = settle(joined.select("page", "bad", F.explode("tokens").alias("token")).join(often.select("token"), "token", "left_semi"))
    # tokens of exactly the same pages say the same: one of them is mined for all, or n of them would make 2^n item sets
    same = ["n", "h1", "h2"]
    alike = spread.groupBy("token").agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("page")).alias("h1"), F.bit_xor(F.xxhash64("page", F.lit(1))).alias("h2"))
    named = alike.groupBy(*same).agg(F.min("token").alias("named"))
    alike = settle(alike.join(named, same).select("named", "token"))
    joined = spread.join(alike.filter("token = named"), "token", "left_semi").groupBy("page", "bad").agg(F.sort_array(F.collect_list("token")).alias("tokens"))
    items = settle(joined.select(F.when(F.col("bad") == 1, F.concat("tokens", F.array(F.lit(BAD)))).otherwise(F.col("tokens")).alias("items")))
    schema = "rule_id long, antecedent array<string>, confidence double, support double"
    if not items.limit(1).count():
        return pages.sparkSession.createDataFrame([], schema)
    n_items = items.count()  # pages without such tokens hold no rule; half a page less stands against rounding
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, (min_pages - 0.5) / n_items), minConfidence=min_confidence).fit(items)
    found = model.associationRules.filter(F.col("consequent")[0] == BAD).select(F.sort_array("antecedent").alias("antecedent"), "confidence", (F.col("support") * n_items / total).alias("support"))
    found = settle(found.withColumn("rule_id", F.monotonically_increasing_id()))
    # a rule is superfluous if one of its proper subsets is as confident: subsets are looked up, not compared pairwise
    short = F.expr("transform(sequence(1, shiftleft(1, size(antecedent)) - 2), m -> filter(antecedent, (x, i) -> (shiftright(m, i) & 1) = 1))")
    subsets = found.filter("size(antecedent) > 1").select("rule_id", "confidence", F.explode(short).alias("subset"))
    other = found.select(F.col("antecedent").alias("subset"), F.col("confidence").alias("least"))
    idle = subsets.join(other, "subset").filter("least >= confidence").select("rule_id").distinct()
    kept = found.join(idle, "rule_id", "left_anti")
    # each mined token stands for all that are alike: a rule for every choice of them
    choice = kept.select("rule_id", F.explode("antecedent").alias("named")).join(alike, "named").groupBy("rule_id", "named").agg(F.sort_array(F.collect_list("token")).alias("t"))
    choices = choice.groupBy("rule_id").agg(F.collect_list("t").alias("lists"))
    every = F.aggregate("lists", F.array(F.array().cast("array<string>")), lambda made, t: F.flatten(F.transform(made, lambda m: F.transform(t, lambda x: F.concat(m, F.array(x))))))
    whole = kept.join(choices, "rule_id").select(F.explode(every).alias("antecedent"), "confidence", "support")
    return settle(whole.select(F.monotonically_increasing_id().alias("rule_id"), F.sort_array("antecedent").alias("antecedent"), "confidence", "support"))


def match(urls: DataFrame, rules: DataFrame) -> DataFrame:
    """url and its best rule's confidence, for distinct urls with tokens that hold a rule's whole antecedent."""
    uses = rules.select("rule_id", F.explode("antecedent").alias("token"))
    rare = urls.select(F.explode("tokens").alias("token")).join(uses.select("token").distinct(), "token", "left_semi").groupBy("token").agg(F.count(F.lit(1)).alias("n"))
    filed = uses.join(rare, "token").groupBy("rule_id").agg(F.min(F.struct("n", "token")).alias("m")).select("rule_id", F.col("m.token").alias("token"))
    index = filed.join(rules, "rule_id").select("token", "rule_id", "antecedent", "confidence")
    hits = urls.select("url", "tokens", F.explode("tokens").alias("token")).join(index, "token").filter(F.size(F.array_except("antecedent", "tokens")) == 0)
    return hits.groupBy("url").agg(F.max("confidence").alias("confidence"), F.min("rule_id").alias("rule_id"))


def judge(pages: DataFrame, labels: DataFrame, explicit: tuple[Rule, ...] = RULES, **mining) -> DataFrame:
    """page_id, host, path, rule, verdict and the mined confidence of every page.

    The longest explicit rule that fits decides (of equally long ones the last by text); else a mined rule blocks, and what neither
    touches is allowed; of several mined rules the most confident is reported. Repeated rows are judged alike; a null
    url has empty parts and no tokens; urls of any length are taken whole; empty tables give an empty result or no
    mined rule; other columns, whatever their names, are not read.
    """
    host, path = parts(F.col("url"))
    rules = mine(pages, labels, **mining)
    urls = pages.select("url").filter(F.col("url").isNotNull()).distinct().select("url", tokens(F.col("url"), host, path).alias("tokens"))
    hits = match(urls, rules).select("url", "confidence")
    longest = sorted(explicit, key=lambda r: (len(r.text), r.text), reverse=True)
    pick = lambda value: F.coalesce(*[F.when(r.fits(F.col("host"), F.col("path")), F.lit(value(r))) for r in longest])
    split = pages.select("page_id", "url", host.alias("host"), path.alias("path"))
    own = F.when(F.col("confidence").isNotNull(), "block").otherwise("allow")
    return split.join(hits, "url", "left").select("page_id", "host", "path", pick(lambda r: r.text).alias("rule"), F.coalesce(pick(lambda r: r.verdict), own).alias("verdict"), "confidence")
