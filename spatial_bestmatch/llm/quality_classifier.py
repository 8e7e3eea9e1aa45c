"""Quality by positive-unlabelled learning.

Trusted positives and unlabelled web text are all that it learns from; labelled negatives are not used. A small network
over dense text features minimises the non-negative unbiased risk: the positives' risk weighted by the class prior, plus
the unlabelled risk less the positives' share in it, the latter held at zero or more. The class prior is estimated first:
a classifier of positives against unlabelled rows ranks both, and the least ratio of the two tails, with a margin for
chance, is the share of positives in the unlabelled rows. At the end the cut is set so that this share of the unlabelled
rows scores 0.5 or more.

All unlabelled rows count. Every one falls into the cell of its nearest prototype (CELLS rows of least hash), and a cell
goes into the risk as its mean with its number of rows; tails and the cut come from histograms of the scores of all
unlabelled rows (the tails of each half under the classifier of the other). So the driver holds a bounded table whatever the corpus. Positives, which are labelled rows, are bounded by
a parameter.

Null and empty texts have the features of no words and are scored like any other. Without positives or unlabelled rows
every score is 0.5. Repeated rows are scored alike; an empty table gives an empty result. Extra columns are not read.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_text, map_arrow, materialise

#: Most trusted positives that a fit uses unless told otherwise: those of least hash. Cells of unlabelled rows, bins of a histogram of scores.
MAX_POSITIVE, CELLS, BINS = 10_000, 2000, 4096
UPPER, LOWER, DIGITS = bytes(range(65, 91)), bytes(range(97, 123)), b"0123456789"
FEATURES = ("log_words", "mean_length", "distinct", "top_share", "pairs", "capitals", "digits", "symbols", "bangs", "commas", "other", "line_repeats", "log_line_words", "short_words", "long_words")


def features(text: str) -> list[float]:
    words, raw = text.split(), text.encode()
    n, size = max(1, len(words)), max(1, len(raw))
    lines = [x for x in text.split("\n") if x.strip()]
    count = lambda chars: len(raw) - len(raw.translate(None, chars))
    counts = Counter(words)
    letters = count(UPPER) + count(LOWER)
    lengths = list(map(len, words))
    pairs = len(set(zip(words, words[1:], strict=False)))
    return [
        float(np.log1p(len(words))),
        sum(lengths) / n,
        len(counts) / n**0.8,
        max(counts.values(), default=0) / n,
        pairs / n,
        count(UPPER) / max(1, letters),
        count(DIGITS) / size,
        count(b"#*$%&|<>~^_{}[]=\\@") / n,
        count(b"!?") / n,
        count(b".,;:") / n,
        count(b"()'\"-/+`") / n,
        1 - len(set(lines)) / max(1, len(lines)),
        float(np.log1p(len(words) / max(1, len(lines)))),
        sum(k <= 2 for k in lengths) / n,
        sum(k >= 14 for k in lengths) / n,
    ]


@dataclass
class Network:
    mean: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float

    def prepared(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.mean) / self.scale, -6, 6)

    def margin(self, x: np.ndarray) -> np.ndarray:
        return np.tanh(self.prepared(x) @ self.w1 + self.b1) @ self.w2 + self.b2


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def descend(pos: np.ndarray, unl: np.ndarray, weight: np.ndarray, prior: float | None, steps: int, seed: int = 7, hidden: int = 16, batch: int = 1024, rate: float = 0.01, decay: float = 1e-4) -> Network:
    """Adam on the non-negative risk with the logistic loss; without a prior, on plain positives against unlabelled. Rows of
    `unl` are drawn by their weight."""
    n = np.maximum(1, np.round(weight / weight.sum() * 20_000).astype(int))
    both = np.vstack([pos, np.repeat(unl, n, axis=0)])
    net = Network(np.median(both, 0), both.std(0) + 1e-6, np.zeros(0), np.zeros(0), np.zeros(0), 0.0)
    p, u = net.prepared(pos), net.prepared(unl)
    rng = np.random.default_rng(seed)
    d, upto = p.shape[1], np.cumsum(weight / weight.sum())
    w = [rng.normal(0, d**-0.5, (d, hidden)), np.zeros(hidden), rng.normal(0, hidden**-0.5, hidden), np.zeros(1)]
    m, v = [np.zeros_like(a) for a in w], [np.zeros_like(a) for a in w]
    for step in range(1, steps + 1):
        x = np.vstack([p[rng.integers(0, len(p), batch)], u[np.searchsorted(upto, rng.random(batch)).clip(0, len(u) - 1)]])
        a = np.tanh(x @ w[0] + w[1])
        s = sigmoid(a @ w[2] + w[3][0])
        sp, su = s[:batch], s[batch:]
        if prior is None:
            dz = np.concatenate([sp - 1, su]) / batch
        else:
            loss = lambda t: -np.log(np.maximum(1 - t, 1e-12))
            excess = loss(su).mean() - prior * loss(sp).mean()
            if excess >= 0:
                dz = np.concatenate([prior * (sp - 1) - prior * sp, su]) / batch
            else:  # climb back out of the negative part
                dz = np.concatenate([prior * sp, -su]) / batch
        da = np.outer(dz, w[2]) * (1 - a**2)
        grads = [x.T @ da + decay * w[0], da.sum(0), a.T @ dz + decay * w[2], np.array([dz.sum()])]
        for k, g in enumerate(grads):
            m[k] = 0.9 * m[k] + 0.1 * g
            v[k] = 0.999 * v[k] + 0.001 * g * g
            w[k] = w[k] - rate * (1 - step / (steps + 1)) * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
    net.w1, net.b1, net.w2, net.b2 = w[0], w[1], w[2], float(w[3][0])
    return net


#: Margins lie within the reach of a network's weights; a histogram spans this much to either side, ends included.
REACH = 40.0


def bins(z: np.ndarray) -> np.ndarray:
    return np.clip(((z + REACH) / (2 * REACH) * BINS).astype(int), 0, BINS - 1)


def edge(k: np.ndarray | int) -> np.ndarray | float:
    return k / BINS * 2 * REACH - REACH


def prior_from_tails(pos: np.ndarray, unl: np.ndarray, risk: float = 0.1) -> float:
    """Share of positives in the unlabelled rows, from histograms of the margins of held-out positives and of unlabelled rows."""
    tail_p, tail_u = (h[::-1].cumsum()[::-1] / h.sum() for h in (pos, unl))
    use = tail_p >= 0.05
    chance = np.sqrt(np.log(4 / risk) / 2) * (pos.sum() ** -0.5 + unl.sum() ** -0.5)
    best = np.argmin(np.where(use, (tail_u + chance) / np.maximum(tail_p, 1e-9), np.inf))
    return float(np.clip(tail_u[best] / tail_p[best], 0.05, 0.95))


@dataclass
class Model:
    net: Network | None
    prior: float

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.full(len(x), 0.5) if self.net is None else sigmoid(self.net.margin(x))


Cells = tuple[np.ndarray, np.ndarray]


def fit(pos: np.ndarray, halves: tuple[Cells, Cells], histogram: Callable[[Network, int | None], np.ndarray], steps: int = 2500) -> Model:
    """pos: positives' features; halves: cells (means, rows) of two halves of the unlabelled rows; histogram: of a network's
    margins over all rows of one half or, for None, of both."""
    weight = np.concatenate([h[1] for h in halves])
    if len(pos) < 10 or min(h[1].sum() for h in halves) < 5:
        return Model(None, 0.5)
    priors, middle = [], len(pos) // 2
    for k, (own, other) in enumerate(((pos[:middle], pos[middle:]), (pos[middle:], pos[:middle]))):
        net = descend(own, *halves[k], None, 400)
        priors.append(prior_from_tails(np.bincount(bins(net.margin(other)), minlength=BINS), histogram(net, 1 - k)))
    prior = float(np.mean(priors))
    net = descend(pos, np.vstack([h[0] for h in halves]), weight, prior, steps)
    tail = histogram(net, None)[::-1].cumsum()[::-1]
    net.b2 -= float(edge(int(np.argmin(np.abs(tail / tail[0] - prior)))))
    return Model(net, prior)


def least_hashed(df: DataFrame, limit: int) -> DataFrame:
    return df.orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)


def train(docs: DataFrame, labels: DataFrame, train_rows: Column, label: str = "quality", limit: int = MAX_POSITIVE) -> Model:
    """Positives: rows labelled 1 among `train_rows`, at most `limit` of them. Unlabelled: all rows without any label."""
    known = labels.filter(F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).alias("y"))
    positive = least_hashed(known.filter((F.col("y") == 1) & train_rows).select("doc_id").distinct(), limit)

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        x = [features(t.as_py()) for t in b.column("text")]
        return pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(x, pa.list_(pa.float64()))], ["doc_id", "x"])

    kind = "doc_id long, x array<double>"
    texts = id_text(docs).filter(F.col("doc_id").isNotNull())
    found = map_arrow(texts.join(F.broadcast(positive), "doc_id").select("doc_id", "text"), run, kind).collect()  # `limit` rows
    rows = sorted({(r["doc_id"], *r["x"]) for r in found}, key=lambda r: (hash_order(r[0]), r))
    pos = np.array([r[1:] for r in rows]).reshape(-1, len(FEATURES))
    # Features of all rows first: the join then moves a few numbers a row and no texts.
    unlabelled = materialise(map_arrow(texts, run, kind).join(known.select("doc_id"), "doc_id", "left_anti").select("doc_id", "x"))
    eyes = sorted({(r["doc_id"], *r["x"]) for r in least_hashed(unlabelled, CELLS).collect()})
    if not eyes or not len(pos):
        return Model(None, 0.5)
    centre = np.array([e[1:] for e in eyes])
    scale = centre.std(0) + 1e-6
    near, square = (centre / scale).T, ((centre / scale) ** 2).sum(1)

    def gather(b: pa.RecordBatch) -> pa.RecordBatch:
        x, half = matrix(b), halved(b)
        out = np.zeros((2 * len(centre), len(FEATURES) + 1))
        for k in range(0, len(x), 1024):
            part = x[k : k + 1024]
            cell = (square - 2 * (part / scale) @ near).argmin(1) + len(centre) * half[k : k + 1024]
            np.add.at(out, cell, np.hstack([part, np.ones((len(part), 1))]))
        at = np.flatnonzero(out[:, -1])
        return pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(out[at].tolist(), pa.list_(pa.float64()))], ["cell", "x"])

    sums = [F.sum(F.get("x", F.lit(k))) for k in range(len(FEATURES) + 1)]
    cells = map_arrow(unlabelled, gather, "cell int, x array<double>").groupBy("cell").agg(F.array(*sums).alias("x")).orderBy("cell").collect()  # 2 CELLS rows at most

    def histogram(net: Network, half: int | None) -> np.ndarray:
        def count(b: pa.RecordBatch) -> pa.RecordBatch:
            x = matrix(b) if half is None else matrix(b)[halved(b) == half]
            n = np.bincount(bins(net.margin(x)), minlength=BINS)
            at = np.flatnonzero(n)
            return pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(n[at].astype(np.int64))], ["bin", "n"])

        out = np.zeros(BINS)
        for r in map_arrow(unlabelled, count, "bin int, n long").groupBy("bin").agg(F.sum("n").alias("n")).collect():  # BINS rows at most
            out[r["bin"]] = r["n"]
        return out

    def part(half: int) -> Cells:
        own = np.array([r["x"] for r in cells if r["cell"] // len(centre) == half]).reshape(-1, len(FEATURES) + 1)
        return own[:, :-1] / own[:, -1:], own[:, -1]

    return fit(pos, (part(0), part(1)), histogram)


def halved(b: pa.RecordBatch) -> np.ndarray:
    """0 or 1 for each row, by its id."""
    return (b.column("doc_id").to_numpy().view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(63)).astype(int)


def matrix(b: pa.RecordBatch) -> np.ndarray:
    return b.column("x").flatten().to_numpy().reshape(-1, len(FEATURES))


def hash_order(doc_id: int) -> tuple[int, int]:
    return doc_id * 2654435761 % (1 << 32), doc_id


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        x = np.array([features(t.as_py()) for t in b.column("text")])
        return pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(model.score(x))], ["doc_id", "score"])

    return map_arrow(id_text(docs, id_col, text_col), run, "doc_id long, score double")
