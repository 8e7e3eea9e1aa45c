"""Toxicity: gradient-boosted trees over a few dense features, with isotonic calibration.

Features: densities of an insult lexicon and of a learnt one, closeness to second-person words, capitals, punctuation,
and rates of obfuscation (digits or signs for letters, stretched letters, letters set apart). A bounded sample of
labelled rows is dealt into three parts: the first gives the learnt lexicon (word beginnings that toxic texts hold
several times as often as others), the second the trees (Newton boosting on quantile bins), the third the calibration of
the score (pool adjacent violators). Scoring is a map over all rows.

Null and empty texts have the features of no words and get a score like any other. Rows with a null label are not learnt
from; without labels of both kinds every score is the share of toxic labels (0.5 without any). Repeated rows are scored
alike; an empty table gives an empty result. Columns other than id and text are not read.
"""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_text, map_arrow, materialise, worker_cache

#: Most labelled rows that a fit uses: those of least hash.
MAX_LABELLED = 20_000
# Fixed word lists.
LEXICON = (
    "idiot moron stupid dumb loser scum trash garbage worthless pathetic disgusting clown imbecile cretin fool jerk bastard bitch asshole shit fuck fucking damn "
    "crap pig rat vermin filth filthy ugly retard slut whore freak creep coward liar hate kill die disgrace parasite maggot lowlife degenerate scumbag dumbass "
    "idiote abruti connard salope merde imbécile débile ordure dummkopf idiotin arschloch scheiße trottel abschaum idiota estúpido imbécil basura mierda puta cabrón"
).split()
SECOND = frozenset("you your yours yourself u ur du dich dir dein deine ihr euch tu te toi ton ta tes vous votre vos usted ustedes tú ti contigo vosotros".split())
OUTER = ".,;:!?()[]{}<>\"'*_-~«»“”"
SWAPS = str.maketrans("0134578@$!|", "oieastbasil")
SQUEEZE = re.compile(r"(.)\1+")
SIGNS = re.compile(r"[.\-_*]")
CAPITALS = re.compile(r"(?<![^\W_])[A-Z]{3,}(?![^\W_])")
UPPER, PUNCT = bytes(range(65, 91)), b".,;:!?\"'()[]{}-*#$%&|<>_~^@/\\+="
NEAR = 5
#: Letters of a learnt word beginning, toxic texts that must hold it, how many times as often.
BEGINNING, SUPPORT, LIFT = (3, 7), 6, 4.0
MEMO_LIMIT = 150_000
FEATURES = ("learnt_density", "learnt_distinct", "learnt_hits", "log_words", "density", "distinct", "hits", "near_second", "capitals", "capital_words", "bangs", "questions", "punctuation", "obfuscated", "stretched", "apart")


def vocabulary(words: tuple[str, ...] | list[str] = LEXICON) -> tuple[frozenset[str], frozenset[str]]:
    """Words with plain plurals, and the same with repeated letters squeezed."""
    full = {v for w in words for v in (w, w + "s", w + "es")}
    return frozenset(full), frozenset(SQUEEZE.sub(r"\1", w) for w in full)


WORDS, SQUEEZED = vocabulary()


class Extractor:
    """Features of a text, given the learnt lexicon; whether a word has a beginning in it is remembered."""

    def __init__(self, learnt: frozenset[str]):
        self.learnt = learnt
        self.sizes = sorted({len(x) for x in learnt})
        self.memo: dict[str, bool] = {}

    def has(self, words: list[str]) -> list[str]:
        memo, learnt, sizes = self.memo, self.learnt, self.sizes
        if len(memo) > MEMO_LIMIT:
            memo.clear()
        for w in set(words):
            if w not in memo:
                memo[w] = any(w[:k] in learnt for k in sizes if k <= len(w))
        return [w for w in words if memo[w]]

    def __call__(self, text: str) -> list[float]:
        words = [w.strip(OUTER) for w in text.lower().split()]
        known = self.has(words) if self.learnt else []
        n = max(1, len(words))
        return [len(known) / n, float(min(len(set(known)), 20)), float(min(len(known), 20)), *dense(text, words)]


LONGEST = max(map(len, WORDS))


def set_apart(words: list[str]) -> int:
    """Lexicon words whose letters stand apart: as words of one letter in a row, or with a sign between every two."""
    hits, run = 0, []
    singles = [i for i, w in enumerate(words) if len(w) == 1]
    for at, i in enumerate(singles):
        run.append(words[i])
        if at + 1 == len(singles) or singles[at + 1] != i + 1:
            if len(run) > 2:
                row, k = "".join(run), 0
                while k < len(row) - 2:
                    n = next((n for n in range(LONGEST, 2, -1) if row[k : k + n] in WORDS and k + n <= len(row)), 0)
                    hits += n > 0
                    k += max(1, n)
            run = []
    for w in words:
        if len(w) > 4 and w[1] in ".-_*":
            parts = SIGNS.split(w)
            hits += all(len(p) == 1 for p in parts) and "".join(parts) in WORDS
    return hits


def extractor(learnt: frozenset[str]) -> Extractor:
    return worker_cache(("toxicity", learnt), lambda: Extractor(learnt))


def dense(text: str, words: list[str]) -> list[float]:
    n, raw = max(1, len(words)), text.encode()
    size = max(1, len(raw))
    hits = [i for i, w in enumerate(words) if w in WORDS]
    near = sum(any(w in SECOND for w in words[max(0, i - NEAR) : i + NEAR + 1]) for i in hits)
    hidden = stretched = 0
    for w in words:
        if not w.isalpha() and w not in WORDS:
            plain = w.translate(SWAPS)
            if plain != w and (plain in WORDS or SQUEEZE.sub(r"\1", plain) in SQUEEZED):
                hidden += 1
        elif w not in WORDS and len(w) > 4 and any(a == b == c for a, b, c in zip(w, w[1:], w[2:], strict=False)):
            stretched += SQUEEZE.sub(r"\1", w) in SQUEEZED
    apart = set_apart(words)
    count = lambda chars: len(raw) - len(raw.translate(None, chars))
    return [
        float(np.log1p(len(words))),
        len(hits) / n,
        float(len({words[i] for i in hits})),
        float(min(len(hits), 20)),
        near / n,
        count(UPPER) / size,
        len(CAPITALS.findall(text)) / n,
        count(b"!") / size,
        count(b"?") / size,
        count(PUNCT) / size,
        hidden / n,
        stretched / n,
        apart / n,
    ]


@dataclass
class Trees:
    """Trees of a fixed depth as flat arrays: at each inner node a feature and a threshold, at each leaf a value."""

    feature: np.ndarray  # trees x inner
    threshold: np.ndarray
    leaf: np.ndarray  # trees x leaves
    start: float
    knots: np.ndarray  # calibration
    values: np.ndarray

    def margin(self, x: np.ndarray) -> np.ndarray:
        z = np.full(len(x), self.start)
        rows, depth = np.arange(len(x)), int(np.log2(self.leaf.shape[1])) if len(self.leaf) else 0
        for f, t, v in zip(self.feature, self.threshold, self.leaf, strict=True):
            node = np.zeros(len(x), int)
            for _ in range(depth):
                node = 2 * node + 1 + (x[rows, f[node]] > t[node])
            z += v[node - (len(v) - 1)]
        return z

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.interp(self.margin(x), self.knots, self.values)


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 80, depth: int = 3, rate: float = 0.2, bins: int = 64, ridge: float = 1.0) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Newton boosting of the logistic loss on quantile bins."""
    share = float(np.clip(y.mean(), 1e-3, 1 - 1e-3))
    start = float(np.log(share / (1 - share)))
    cuts = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
    # A rare feature has one quantile; its mean splits it all the same.
    cuts = [np.unique(np.append(c, m)) for c, m in zip(cuts, x.mean(axis=0), strict=True)]
    codes = np.stack([np.searchsorted(c, v, "left") for c, v in zip(cuts, x.T, strict=True)], 1)
    wide = max(len(c) for c in cuts) + 1
    z, inner = np.full(len(y), start), 2**depth - 1
    feats, thresholds, leaves = [], [], []
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-z))
        g, h = p - y, p * (1 - p)
        node = np.zeros(len(y), int)
        f_of, t_of = np.zeros(inner, int), np.full(inner, np.inf)
        for level in range(depth):
            first = 2**level - 1
            at = node - first
            best = np.zeros(2**level)
            split = np.full(2**level, wide)
            for f in range(x.shape[1]):
                key = at * wide + codes[:, f]
                gs = np.bincount(key, g, 2**level * wide).reshape(-1, wide).cumsum(1)
                hs = np.bincount(key, h, 2**level * wide).reshape(-1, wide).cumsum(1)
                gt, ht = gs[:, -1:], hs[:, -1:]
                gain = gs**2 / (hs + ridge) + (gt - gs) ** 2 / (ht - hs + ridge) - gt**2 / (ht + ridge)
                gain[:, len(cuts[f]) :] = 0
                k = gain.argmax(1)
                top = gain[np.arange(len(k)), k]
                for n in np.flatnonzero(top > best + 1e-9):
                    best[n], split[n] = top[n], k[n]
                    f_of[first + n], t_of[first + n] = f, cuts[f][k[n]]
            node = 2 * node + 1 + (codes[np.arange(len(y)), f_of[node]] > split[at])
        leaf = node - inner
        value = -rate * np.bincount(leaf, g, 2**depth) / (np.bincount(leaf, h, 2**depth) + ridge)
        z += value[leaf]
        feats.append(f_of)
        thresholds.append(t_of)
        leaves.append(value)
    return np.array(feats), np.array(thresholds), np.array(leaves), start


def isotonic(z: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots and values of the least-squares increasing fit; each block is smoothed by one row of either kind."""
    order = np.argsort(z, kind="stable")
    blocks: list[list[float]] = []  # sum, count, from, to
    for s, t in zip(z[order], y[order], strict=True):
        blocks.append([t, 1.0, s, s])
        while len(blocks) > 1 and (blocks[-2][3] == blocks[-1][2] or blocks[-2][0] / blocks[-2][1] >= blocks[-1][0] / blocks[-1][1]):
            b = blocks.pop()
            blocks[-1] = [blocks[-1][0] + b[0], blocks[-1][1] + b[1], blocks[-1][2], b[3]]
    knots = np.array([k for b in blocks for k in b[2:]])
    values = np.array([(b[0] + 0.5) / (b[1] + 1) for b in blocks for _ in range(2)])
    return knots, np.maximum.accumulate(values)


def fit(x: np.ndarray, y: np.ndarray, apart: np.ndarray) -> Trees:
    """`apart` marks the rows that calibrate."""
    if not len(y) or y.min() == y.max() or len(set(y[~apart])) < 2 or len(set(y[apart])) < 2:
        share = float(y.mean()) if len(y) else 0.5
        none = np.zeros((0, 1))
        return Trees(none.astype(int), none, none, 0.0, np.array([0.0]), np.array([share]))
    grown = boost(x[~apart], y[~apart])
    trees = Trees(*grown, np.zeros(1), np.zeros(1))
    trees.knots, trees.values = isotonic(trees.margin(x[apart]), y[apart])
    return trees


SCHEMA = "doc_id long, score double"


def fold(doc_id: Column, parts: int) -> Column:
    return F.pmod(F.crc32(doc_id.cast("string")), F.lit(parts))


def labelled(docs: DataFrame, labels: DataFrame, label: str, train: Column, limit: int) -> DataFrame:
    """(doc_id, text, y, part) of at most `limit` labelled rows in the training part: a bounded table."""
    chosen = labels.filter(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & train).select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("double").alias("y"))
    chosen = chosen.orderBy(F.xxhash64("doc_id"), "doc_id", "y").limit(limit).withColumn("part", F.pmod(F.xxhash64("doc_id", F.lit("part")), F.lit(3)).cast("int"))
    return id_text(docs).join(F.broadcast(chosen), "doc_id")


def lexicon(rows: DataFrame, entries: int) -> frozenset[str]:
    """Beginnings of words that are more frequent by LIFT in the toxic texts of `rows` (text, y); the `entries` that most of
    these texts hold."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        counts: tuple[Counter, Counter] = (Counter(), Counter())
        for t, y in zip(b.column("text").to_pylist(), b.column("y").to_pylist(), strict=True):
            words = {w.strip(OUTER) for w in t.lower().split()}
            counts[y > 0.5].update({w[:k] for w in words for k in range(BEGINNING[0], min(BEGINNING[1], len(w)) + 1)})
        keys = list(counts[0].keys() | counts[1].keys())
        return pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), *(pa.array([c[k] for k in keys], pa.int64()) for c in counts)], ["w", "clean", "toxic"])

    n = {r["y"]: r["n"] for r in rows.groupBy("y").agg(F.count("*").alias("n")).collect()}
    counted = map_arrow(rows.select("text", "y"), run, "w string, clean long, toxic long").groupBy("w").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    lift = (F.col("toxic") / n.get(1.0, 1)) / ((F.col("clean") + 1) / n.get(0.0, 1))
    return frozenset(r["w"] for r in counted.filter((F.col("toxic") >= SUPPORT) & (lift >= LIFT)).orderBy(F.desc("toxic"), "w").limit(entries).collect())


@dataclass
class Judge:
    learnt: frozenset[str]
    trees: Trees

    def score(self, texts: list[str | None]) -> np.ndarray:
        own = extractor(self.learnt)
        return self.trees.score(np.array([own(t or "") for t in texts]))


def train(docs: DataFrame, labels: DataFrame, train_rows: Column, label: str = "toxic", limit: int = MAX_LABELLED, entries: int = 3000) -> Judge:
    """`limit` bounds the labelled rows that are learnt from, `entries` the learnt lexicon, a part of the model."""
    rows = materialise(labelled(docs, labels, label, train_rows, limit))
    learnt = lexicon(rows.filter("part = 0"), entries)

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        x = [extractor(learnt)(t) for t in b.column("text").to_pylist()]
        return pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("y"), b.column("part"), pa.array(x, pa.list_(pa.float64()))], ["doc_id", "y", "part", "x"])

    found = map_arrow(rows.filter("part > 0").select("doc_id", "y", "part", "text"), run, "doc_id long, y double, part int, x array<double>").collect()  # `limit` rows
    found = sorted((r["doc_id"], r["y"], r["part"], tuple(r["x"])) for r in found)
    x = np.array([r[3] for r in found]).reshape(-1, len(FEATURES))
    return Judge(learnt, fit(x, np.array([r[1] for r in found]), np.array([r[2] for r in found]) == 2))


def score(docs: DataFrame, judge: Judge, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(judge.score(b.column("text").to_pylist()))], ["doc_id", "score"])

    return map_arrow(id_text(docs, id_col, text_col), run, SCHEMA)


def without_toxic(docs: DataFrame, judge: Judge, text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """The rows whose score is under the threshold, unchanged."""
    place = docs.columns.index(text_col)

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        return b.filter(pa.array(judge.score(b.column(place).to_pylist()) < threshold))

    return map_arrow(docs, run, docs.schema)
