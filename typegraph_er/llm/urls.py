"""URL filters: association rules mined by FP-growth from labelled URLs, behind fixed rules.

Native throughout. Labels: a row that a fixed rule decides has its verdict, a row whose host
holds a word of a seed list is one to block, rows of a table of labels have theirs, and any
other counts as allowed, so that a mined rule must tell unwanted URLs from all the rest. The
seed word itself is no token of the row that it labels: what is mined are the other tokens
that come with it, and those find hosts that no list names. Seeds are rules of their own.
"""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.scratch import cut
from .common import ascii_lower, table

#: (host, path, verdict)
RULES = [("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block")]
#: Words in a host that label it as unwanted.
SEEDS = ["ads", "adult", "bets", "casino", "gambling", "pills", "porn", "spam", "viagra", "xxx"]


def parse(url: Column) -> tuple[Column, Column]:
    """(host, path): host to the first of / ? # after ://, A-Z lowered; path to ? or #. Null or no :// gives two empty strings."""
    u = F.coalesce(url, F.lit(""))
    at = F.locate("://", u)
    rest = F.when(at > 0, F.substr(u, at + 3)).otherwise(F.lit(""))
    host = F.regexp_extract(rest, "^[^/?#]*", 0)
    path = F.regexp_extract(F.substr(rest, F.length(host) + 1), "^[^?#]*", 0)
    return ascii_lower(host), path


def fixed_rule(host: Column, path: Column, rules=RULES) -> Column:
    """struct(size, rule, verdict) of the longest rule that fits, else null. A rule fits its host and all subdomains."""
    fits = [
        F.when(((host == h) | host.endswith(f".{h}")) & path.startswith(p), F.struct(F.lit(len(h) + len(p)).alias("size"), F.lit(h + p).alias("rule"), F.lit(v).alias("verdict")))
        for h, p, v in rules
    ]
    return F.array_max(F.array_compact(F.array(*fits)))


def tokens(host: Column, path: Column, url: Column) -> Column:
    """Distinct tokens: words of the host's labels, its ending, words of the path, names in the query, a fragment; numbers are one token."""
    parts = F.split(host, "[.-]")
    words = F.transform(F.split(F.lower(path), "[^\\p{L}\\p{N}]+"), lambda w: F.concat(F.lit("p:"), F.regexp_replace(w, "^[0-9]+$", "#")))
    query = F.regexp_extract_all(F.coalesce(url, F.lit("")), F.lit("[?&]([^=&#]+)"), 1)
    every = F.concat(
        F.transform(parts, lambda w: F.concat(F.lit("h:"), F.regexp_replace(w, "^[0-9]+$", "#"))),
        F.array(F.concat(F.lit("e:"), F.substring_index(host, ".", -1))),
        words,
        F.transform(query, lambda w: F.concat(F.lit("q:"), w)),
        F.when(F.coalesce(url, F.lit("")).contains("#"), F.array(F.lit("f:"))).otherwise(F.array().cast("array<string>")),
    )
    return F.array_except(F.array_distinct(every), F.array(F.lit("p:"), F.lit("h:"), F.lit("e:")))


def given(spark: SparkSession, hosts: list[str]) -> DataFrame:
    """(a, v, c, lift) like mined rules, above them all: hosts with these words are to block."""
    rows = [F.struct(F.array(F.lit(f"h:{w}")).alias("a"), F.lit("block").alias("v"), F.lit(1.0).alias("c"), F.lit(float("inf")).alias("lift")) for w in hosts or [""]]
    return spark.range(1).select(F.inline(F.array(*rows)))


def mine(labelled: DataFrame, support: float = 0.002, confidence: float = 0.9, least: int = 5) -> DataFrame:
    """(a, v, c, lift): antecedent tokens, verdict, confidence and lift, from rows (items array with one of v:allow, v:block).

    All rules of enough support and confidence that say more than the verdict's share of all
    rows does, but those that a more general one of the same verdict and of no less confidence,
    to 0.02, covers. least: rows that a rule must hold in, at
    any size, as what fewer share says nothing. Empty table: no rules.
    """
    n = labelled.count()
    if n < least:
        return given(labelled.sparkSession, []).where("false")
    model = FPGrowth(itemsCol="items", minSupport=max(support, least / n), minConfidence=confidence).fit(labelled)
    rules = model.associationRules.where(F.element_at("consequent", 1).isin("v:allow", "v:block"))
    rules = cut(rules.select(F.array_sort("antecedent").alias("a"), F.substr(F.element_at("consequent", 1), F.lit(3)).alias("v"), F.col("confidence").alias("c"), "lift").where("lift > 1"))
    # a covering rule is looked up by its first token, which the covered one holds too
    short = rules.select(F.element_at("a", 1).alias("token"), F.col("a").alias("a2"), "v", F.col("c").alias("c2"))
    long_ = rules.select("a", "v", "c", F.explode("a").alias("token")).join(short, ["token", "v"])
    covered = long_.where((F.size("a2") < F.size("a")) & (F.col("c2") >= F.col("c") - 0.02) & (F.size(F.array_except("a2", "a")) == 0))
    return cut(rules.join(covered.select("a", "v").distinct(), ["a", "v"], "left_anti").select("a", "v", "c", "lift"))


def indexed(rules: DataFrame) -> DataFrame:
    """rules plus the token by which each is looked up: the one that fewest rules hold."""
    every = rules.select("a", "v", "lift", F.explode("a").alias("token"))
    held = every.groupBy("token").agg(F.count(F.lit(1)).alias("n"))
    return every.join(held, "token").groupBy("a", "v", "lift").agg(F.min_by("token", F.struct("n", "token")).alias("token"))


def matched(rows: DataFrame, rules: DataFrame) -> DataFrame:
    """(items, mined): verdict of the rules for each distinct array of items that any fits.

    The rule of most lift decides, block before allow at a tie. Rules are looked up in an
    inverted index on one token; the index is broadcast if it is small.
    """
    index = cut(indexed(rules))
    few = index.count() <= 100_000
    d = rows.select("items").distinct().withColumn("token", F.explode("items")).join(F.broadcast(index) if few else index, "token")
    d = d.where(F.size(F.array_except("a", "items")) == 0)
    return d.groupBy("items").agg(F.max(F.struct("lift", "v"))["v"].alias("mined"))


def judge(pages: DataFrame, url: str = "url", rules=RULES, seeds=SEEDS, labels: DataFrame | None = None, **mining) -> DataFrame:
    """pages plus host, path, rule and verdict. Without any rule that fits a url is allowed.

    labels: (url, verdict) of urls that were judged by hand, on top of the labels from rules
    and seeds. Null urls have empty host and path. Empty table: empty result. Repeated rows
    are judged alike. Columns named host, path, rule or verdict in pages are replaced.
    """
    names = [c for c in pages.columns if c not in ("host", "path", "rule", "verdict")]
    host, path = parse(F.col(url))
    d = pages.select(F.struct(*names).alias("__row"), F.col(url).alias("__url"), host.alias("host"), path.alias("path"))
    fix = fixed_rule(F.col("host"), F.col("path"), rules)
    d = d.withColumns({"__fix": fix, "items": tokens(F.col("host"), F.col("path"), F.col("__url"))})
    seeded = F.arrays_overlap(F.split("host", "[.-]"), F.array(*map(F.lit, seeds)))
    label = F.coalesce(F.col("__fix.verdict"), F.when(seeded, F.lit("block")), F.lit("allow"))
    train = d.select("__url", "items", label.alias("label"))
    if labels is not None:
        known = labels.select(F.col("url").alias("__url"), F.col("verdict").alias("known")).dropDuplicates(["__url"])
        train = train.join(known, "__url", "left").withColumn("label", F.coalesce("known", "label"))
    own = F.array(*[F.lit(f"h:{w}") for w in seeds])
    train = train.select(F.concat(F.array_except("items", own), F.array(F.concat(F.lit("v:"), "label"))).alias("items"))
    found = cut(matched(d, mine(train, **mining).unionByName(given(pages.sparkSession, seeds))))
    few = found.count() <= 100_000
    out = d.join(F.broadcast(found) if few else found, "items", "left")
    verdict = F.coalesce(F.col("__fix.verdict"), "mined", F.lit("allow"))
    return out.select(*[F.col("__row").getField(n).alias(n) for n in names], "host", "path", F.col("__fix.rule").alias("rule"), verdict.alias("verdict"))


def op8_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Verdicts of all pages' urls."""
    return judge(table(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict", "url")
