"""Quality rules by weak supervision: rules vote, expectation-maximisation weighs them.

Native throughout: features, votes and posteriors are column expressions; the only rows that
reach the driver are the counts of vote patterns, at most 3 ** (number of rules).
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.scratch import cut
from .common import table, words

GOOD, BAD, ABSTAIN = 1, -1, 0


def with_features(docs: DataFrame, text: str = "text", prefix: str = "q_") -> DataFrame:
    """docs plus the feature columns, each named with the prefix.

    Null text counts as empty. Lines are split at \\n only; a line counts if it holds a word.
    Repeated words are those that some 3-word window covers whose words stand at another
    place of the same text too, found by sorting the document's windows.
    """
    p = prefix
    t = F.coalesce(F.col(text), F.lit(""))
    many = lambda chars: F.regexp_count(t, F.lit(chars)).cast("long")
    d = docs.withColumns(
        {
            f"{p}w": words(F.col(text)),
            f"{p}lines": F.filter(F.split(t, "\n", -1), lambda s: s.rlike("[^\\x20\\x09-\\x0D]")),
            f"{p}symbols": many("[#*$%&|<>]"),
            f"{p}upper": many("[A-Z]"),
            f"{p}shouts": many("!"),
        }
    )
    # each window as (words, place), sorted; then each beside the next one in that order
    d = d.withColumn(
        f"{p}windows",
        F.expr(
            f"case when size({p}w) < 4 then null else sort_array(slice(arrays_zip({p}w, slice({p}w, 2, size({p}w)), "
            f"slice({p}w, 3, size({p}w)), sequence(0, size({p}w) - 1)), 1, size({p}w) - 2)) end"
        ),
    )
    d = d.withColumn(f"{p}pairs", F.expr(f"arrays_zip({p}windows, slice({p}windows, 2, size({p}windows)))"))
    x, y = f"z.{p}windows", "z.`1`"
    d = d.withColumn(f"{p}pairs", F.expr(f"filter({p}pairs, z -> {x}.`2` = {y}.`2` and {x}.`1` = {y}.`1` and {x}.{p}w = {y}.{p}w)"))
    d = d.withColumn(f"{p}at", F.expr(f"sort_array(array_distinct(concat(transform({p}pairs, z -> {x}.`3`), transform({p}pairs, z -> {y}.`3`))))"))
    return d.withColumns(
        {
            f"{p}n_words": F.size(f"{p}w").cast("long"),
            f"{p}word_chars": F.length(F.array_join(f"{p}w", "")).cast("long"),
            f"{p}n_lines": F.size(f"{p}lines").cast("long"),
            f"{p}dup_lines": (F.size(f"{p}lines") - F.size(F.array_distinct(f"{p}lines"))).cast("long"),
            f"{p}repeat_words": F.expr(
                f"cast(aggregate(transform(coalesce({p}at, cast(array() as array<int>)), (x, j) -> least(3, coalesce(get({p}at, j + 1) - x, 3))), 0, (s, x) -> s + x) as bigint)"
            ),
        }
    ).drop(f"{p}w", f"{p}lines", f"{p}windows", f"{p}pairs", f"{p}at")


def votes(prefix: str = "q_") -> dict[str, Column]:
    """Rule name -> vote (1 good, -1 bad, 0 abstains)."""
    c = lambda n: F.col(prefix + n)
    n = F.greatest(c("n_words"), F.lit(1))

    def rule(bad: Column, good: Column) -> Column:
        return F.when(bad, BAD).when(good, GOOD).otherwise(ABSTAIN)

    return {
        "length": rule(c("n_words") < 50, c("n_words") >= 80),
        "symbols": rule(c("symbols") > 0.2 * n, c("symbols") <= 0.05 * n),
        "repeats": rule(c("repeat_words") > 0.4 * n, c("repeat_words") < 0.2 * n),
        "lines": rule(c("dup_lines") > 0.5 * c("n_lines"), c("dup_lines") <= 0.1 * c("n_lines")),
        "word_length": rule((c("word_chars") < 2.5 * n) | (c("word_chars") > 14 * n), c("word_chars").between(3 * n, 11 * n)),
        "case": rule(c("upper") > 0.4 * c("word_chars"), c("upper") < 0.15 * c("word_chars")),
        "shouts": rule(c("shouts") > 0.3 * n, c("shouts") < 0.05 * n),
    }


@dataclass(frozen=True)
class VoteModel:
    """share: class -> its share of the documents. chance: class -> rule -> vote -> probability.

    The classes are "good" and one kind of junk for each rule.
    """

    share: dict[str, float]
    chance: dict[str, dict[str, dict[int, float]]]

    def posterior(self, prefix: str = "q_") -> Column:
        """Probability that a document is good, given its votes."""
        rules, total = votes(prefix), F.lit(1.0)
        for kind, share in self.share.items():
            if kind == "good":
                continue
            score = F.lit(math.log(share / self.share["good"]))
            for name, vote in rules.items():
                ratio = {v: math.log(self.chance[kind][name][v] / self.chance["good"][name][v]) for v in (GOOD, BAD, ABSTAIN)}
                score = score + F.when(vote == GOOD, ratio[GOOD]).when(vote == BAD, ratio[BAD]).otherwise(ratio[ABSTAIN])
            total = total + F.exp(score)
        return 1 / total

    def of(self, pattern: tuple[int, ...]) -> dict[str, float]:
        """Posterior of every class for one vote pattern."""
        names = list(self.chance["good"])
        logs = {k: math.log(s) + sum(math.log(self.chance[k][n][v]) for n, v in zip(names, pattern)) for k, s in self.share.items()}
        top = max(logs.values())
        w = {k: math.exp(x - top) for k, x in logs.items()}
        return {k: x / sum(w.values()) for k, x in w.items()}


#: Belief about the votes before the data: on good documents, on junk of the rule's own kind, on other junk.
BELIEF = {
    "good": {GOOD: 0.93, BAD: 0.01, ABSTAIN: 0.06},
    "own": {GOOD: 0.05, BAD: 0.90, ABSTAIN: 0.05},
    "other": {GOOD: 0.80, BAD: 0.12, ABSTAIN: 0.08},
}


def learn(patterns: dict[tuple[int, ...], int], names: list[str], balance: float = 0.8, weight: float = 0.2, rounds: int = 200) -> VoteModel:
    """Expectation-maximisation over counted vote patterns: a mixture of good documents and kinds of junk.

    Kinds of junk trip different rules, so rules hardly agree among bad documents; one single
    bad class would drift to the two rules that agree most. With a kind for each rule, the
    step estimates how often each kind occurs and how each rule votes on it and on good
    documents, that is the rules' accuracies. balance: believed share of good documents.
    weight: how much beliefs count, as a share of the documents. No patterns: beliefs alone.
    """
    total = sum(patterns.values()) or 1
    share = {"good": balance} | {n: (1 - balance) / len(names) for n in names}
    start = dict(share)
    belief = {k: {n: BELIEF["good" if k == "good" else "own" if k == n else "other"] for n in names} for k in share}
    model = VoteModel(share, belief)
    for _ in range(rounds):
        size = {k: weight * total * s for k, s in start.items()}
        count = {k: {n: {v: size[k] * p for v, p in belief[k][n].items()} for n in names} for k in share}
        mass = dict(size)
        for pattern, many in patterns.items():
            for k, w in model.of(pattern).items():
                mass[k] += w * many
                for n, vote in zip(names, pattern):
                    count[k][n][vote] += w * many
        new = VoteModel({k: m / sum(mass.values()) for k, m in mass.items()}, {k: {n: {v: x / sum(c.values()) for v, x in c.items()} for n, c in rows.items()} for k, rows in count.items()})
        moved = max(abs(new.share[k] - model.share[k]) for k in share)
        model = new
        if moved < 1e-7:
            break
    return model


def fit(featured: DataFrame, prefix: str = "q_") -> VoteModel:
    """Count vote patterns over all documents and learn from the counts."""
    rules = votes(prefix)
    rows = featured.select(*[v.alias(k) for k, v in rules.items()]).groupBy(*rules).count().collect()
    return learn({tuple(r[k] for k in rules): r["count"] for r in rows}, list(rules))


def base_failed(prefix: str = "q_") -> Column:
    n, r = F.col(f"{prefix}n_words"), F.col(f"{prefix}repeat_words")
    return (n < 50) | (100 * r > 50 * n)


def kept(model: VoteModel, cut_at: float = 0.5, prefix: str = "q_") -> Column:
    return ~base_failed(prefix) & (model.posterior(prefix) >= cut_at)


def filter_documents(docs: DataFrame, text: str = "text", cut_at: float = 0.5) -> DataFrame:
    """The rows of docs that stay, with docs' own columns. Null or empty text never stays."""
    prefix = "__q_"
    names = list(docs.columns)
    model = fit(with_features(docs.select(text), text, prefix), prefix)
    # a filter is not pushed below a row number, so features are made once a row and not once a use
    featured = with_features(docs, text, prefix).withColumn(f"{prefix}row", F.monotonically_increasing_id())
    return featured.where((F.col(f"{prefix}row") >= 0) & kept(model, cut_at, prefix)).select(*names)


def op9_quality_votes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per row of documents, repeats included; null text has no words and fails."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    f = cut(with_features(docs).drop("text"))
    model = fit(f)
    return f.select(
        "doc_id",
        F.col("q_n_words").alias("n_words"),
        F.col("q_word_chars").alias("word_chars"),
        F.col("q_symbols").alias("n_symbols"),
        F.col("q_dup_lines").alias("n_dup_lines"),
        F.col("q_repeat_words").alias("n_repeat_words"),
        base_failed().alias("base_failed"),
        kept(model).alias("kept"),
        model.posterior().alias("quality"),
    )
