"""Quality rules by weak supervision, with DataFrame functions alone.

Each rule votes good (1), bad (-1) or abstains (0) on a document. A rule that looks for one fault abstains where it finds
none, which tells something; a rule that votes both ways abstains where it cannot tell, whatever the class. Counts of
vote patterns (at most 3^rules rows, whatever the corpus) feed an expectation-maximisation of every rule's rates under each
class. Bad documents come in kinds, one for each rule that may find them, since faults exclude one another more often than
not: under a single bad class the commonest fault would be bad and the next one good. The posterior probability of good
quality decides instead of an all-must-pass filter.

Base measures: `n_words` of maximal runs outside space and tab..carriage return; `word_chars` code points in words;
`n_symbols` characters of #*$%&|<>; `n_dup_lines` lines with a word that equal an earlier line; `n_repeat_words` words
covered by 8-word windows that occur twice or more in the text (windows are compared by a 64-bit hash).

Null and empty texts have no words and fail the base test. Repeated rows are scored alike, each on its own. On an empty
table the rates stay at their start values and no row results. Other columns are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_text, materialise

WINDOW = 8


def measures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, base measures, and the few more that the rules use)."""
    df = id_text(docs, id_col, text_col).withColumn("words", F.filter(F.split("text", "[\\x20\\x09-\\x0D]+"), lambda w: w != ""))
    df = df.withColumn("n_words", F.size("words").cast("long"))
    lines = F.filter(F.split("text", "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]"))
    df = df.withColumn("lines", lines)
    wide = F.when(F.col("n_words") >= WINDOW, F.transform(F.sequence(F.lit(1), (F.col("n_words") - WINDOW + 1).cast("int")), lambda i: F.xxhash64(F.slice("words", i, WINDOW))))
    df = df.withColumn("windows", F.coalesce(wide, F.array().cast("array<bigint>")))
    bare = lambda pattern: F.length(F.regexp_replace("text", pattern, ""))
    df = df.select(
        "doc_id",
        "n_words",
        bare("[\\x20\\x09-\\x0D]+").cast("long").alias("word_chars"),
        bare("[^#*$%&|<>]+").cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.size("lines").cast("long").alias("n_lines"),
        bare("[^!]+").cast("long").alias("n_bangs"),
        bare("[^\\p{Lu}]+").cast("long").alias("n_upper"),
        bare("[^\\p{L}]+").cast("long").alias("n_letters"),
        bare("[^\\p{L}\\p{N}]+").cast("long").alias("n_plain"),
        F.size(F.array_distinct("words")).cast("long").alias("n_distinct"),
        F.when(F.size(F.array_distinct("windows")) < F.size("windows"), F.col("windows")).alias("windows"),
    )
    # Only texts with a repeated window go on: sort (hash, place), keep places next to an equal hash, then the union of their windows.
    pairs = F.sort_array(F.transform("windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    df = df.withColumn("pairs", pairs)
    hash_at = lambda i: F.get(F.col("pairs"), i)["h"]
    twin = F.filter(F.transform("pairs", lambda p, i: F.when(F.coalesce(hash_at(i - 1) == p["h"], F.lit(False)) | F.coalesce(hash_at(i + 1) == p["h"], F.lit(False)), p["i"])), lambda x: x.isNotNull())
    df = df.withColumn("places", F.sort_array(twin))
    covered = F.aggregate(
        F.transform("places", lambda p, i: F.least(F.lit(WINDOW), F.coalesce(F.get(F.col("places"), i + 1) - p, F.lit(WINDOW)))),
        F.lit(0).cast("long"),
        lambda a, x: a + x,
    )
    return df.withColumn("n_repeat_words", F.coalesce(covered, F.lit(0)).cast("long")).drop("windows", "pairs", "places")


def rules() -> dict[str, Column]:
    """Votes by name: 1 good, -1 bad, 0 abstains. A rule that looks for one fault abstains where it does not find it;
    all abstain where the text is too short to tell."""
    n, letters = F.col("n_words"), F.col("n_letters")

    def fault(share: Column, bad: float, enough: Column) -> Column:
        return F.when(enough & (share > bad), -1).otherwise(0)

    return {
        "symbols": fault(F.col("n_symbols") / n, 0.25, n > 0),
        "bangs": fault(F.col("n_bangs") / n, 0.3, n > 0),
        "capitals": fault(F.col("n_upper") / letters, 0.4, letters > 0),
        "repeats": fault(F.col("n_repeat_words") / n, 0.25, n >= 20),
        "lines": fault(F.col("n_dup_lines") / F.col("n_lines"), 0.3, F.col("n_dup_lines") >= 3),
        "other_characters": fault(1 - F.col("n_plain") / F.col("word_chars"), 0.15, n >= 20),
        "variety": F.when(n < 20, 0).when(F.col("n_distinct") < n / 10, -1).when(F.col("n_distinct") > n / 4, 1).otherwise(0),
        "word_length": F.when(n < 20, 0).when(~(F.col("word_chars") / n).between(2, 15), -1).when((F.col("word_chars") / n).between(3, 10), 1).otherwise(0),
    }


#: Rules that vote both ways. Most of the good documents on which a rule may vote bad: what makes the first class the good one.
BOTH_WAYS, FALSE_ALARM = frozenset(("variety", "word_length")), 0.01


@dataclass(frozen=True)
class Mixture:
    """Shares of the classes, good first and then a bad kind for each rule; chance of a bad vote by class and rule, where
    the rule has an outcome at all. The other outcome is 1 for a rule of both ways, else 0."""

    share: np.ndarray
    bad: np.ndarray
    both_ways: tuple[bool, ...]

    def outcome(self, votes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(votes bad, has an outcome), a row for each pattern."""
        return votes == -1, (votes != 0) | ~np.array(self.both_ways)

    def log_joint(self, votes: np.ndarray) -> np.ndarray:
        """(patterns x classes)."""
        bad, has = self.outcome(votes)
        return np.log(self.share) + (bad & has) @ np.log(self.bad).T + (~bad & has) @ np.log(1 - self.bad).T

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        """(patterns x classes)."""
        z = self.log_joint(votes)
        e = np.exp(z - z.max(1, keepdims=True))
        return e / e.sum(1, keepdims=True)

    def log_likelihood(self, votes: np.ndarray, count: np.ndarray) -> float:
        """Of the counted patterns, and of the documents that are added."""
        z = self.log_joint(votes)
        top = z.max(1)
        own = count @ (top + np.log(np.exp(z - top[:, None]).sum(1)))
        return float(own + np.log(self.share).sum() + np.log(self.bad).sum() + np.log(1 - self.bad).sum())


def fit(patterns: list[tuple[tuple[int, ...], int]], both_ways: tuple[bool, ...], rounds: int = 200, close: float = 1e-9) -> Mixture:
    """Expectation-maximisation from counted vote patterns. Start: seven in ten are good; in a rule's own kind it votes bad
    four times in five, in others once in five. On good documents it does so FALSE_ALARM of the time at most, a bound on
    each rate alone, so every round still raises the likelihood. One document of each outcome and class is added."""
    n = len(both_ways)
    share = np.array([0.7, *[0.3 / n] * n])
    bad = np.vstack([np.full(n, FALSE_ALARM), np.where(np.eye(n, dtype=bool), 0.8, 0.2)])
    model = Mixture(share, bad, both_ways)
    if not patterns:
        return model
    votes, count = np.array([p for p, _ in patterns]), np.array([float(c) for _, c in patterns])
    says, has = model.outcome(votes)
    before = -math.inf
    for _ in range(rounds):
        weight = model.posterior(votes) * count[:, None]
        share = weight.sum(0) + 1
        bad = (weight.T @ (says & has) + 1) / (weight.T @ has + 2)
        bad[0] = np.minimum(bad[0], FALSE_ALARM)
        model = Mixture(share / share.sum(), bad, both_ways)
        now = model.log_likelihood(votes, count)
        if now - before <= close * abs(now):
            break
        before = now
    return model


def judge(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """Base measures, `base_failed`, the posterior and `kept` for every document."""
    table = materialise(measures(docs))
    votes = rules()
    voted = table.select("*", *[v.cast("int").alias(f"vote_{k}") for k, v in votes.items()])
    names = [f"vote_{k}" for k in votes]
    counted = voted.groupBy(*names).count().collect()  # 3^rules rows at most
    model = fit([(tuple(row[:-1]), row[-1]) for row in counted], tuple(k in BOTH_WAYS for k in votes))
    odds = F.lit(0.0)  # of the bad kinds against good
    for share, bad in zip(model.share[1:], model.bad[1:], strict=True):
        z = F.lit(float(np.log(share / model.share[0])))
        for c, two, b, g in zip(names, model.both_ways, bad, model.bad[0], strict=True):
            z = z + F.when(F.col(c) == -1, float(np.log(b / g))).when(F.col(c) == (1 if two else 0), float(np.log((1 - b) / (1 - g)))).otherwise(0.0)
        odds = odds + F.exp(z)
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    p = 1 / (1 + odds)
    return voted.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & (p >= threshold)).alias("kept"), p.alias("quality_probability"))
