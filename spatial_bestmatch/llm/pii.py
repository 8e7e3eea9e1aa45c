"""Personal data: fixed patterns, widened by a skip-chain conditional random field.

Base spans come from patterns (e-mail, IPv4 address, payment card with a Luhn check, international phone number).
A binary random field then labels the document's *nodes* as entity or not: the base spans themselves (observed as
entities), runs of 7 to 19 digits with separators, tokens with an at sign or with many digits, tokens that equal the
local part of one of the document's e-mail addresses, and names: capitalised words that follow a title (Mr, Frau, ...) or
equal a piece of an e-mail's local part, and every other place where such a word stands. A word that the document also
writes in lower case is no name. Chain edges join nodes that stand next to each other; skip edges join nodes that repeat or
resemble one another wherever they stand: the same address, digits, last seven digits, local part or name. Each node is
linked to the first and to the latest earlier node with the same key, so there are as many skip edges as nodes, never all
pairs. Loopy sum-product passes messages over all documents of a batch at once; nodes believed to be entities outside base
spans are added as spans of kind `entity`. Base spans always stay.

The potentials are fitted piecewise from counts over the whole corpus, with the base spans as distant labels: at most 2^13
feature patterns and eight edge counts reach the driver. Only nodes that a pattern can decide are counted (a full address,
a plus sign, four dotted parts, 16 digits or more): other numbers and names have no label to learn from, so they have
fixed potentials, and share the couplings.

A null or empty text has no spans. Repeated rows are treated alike. An empty table gives an empty result. Offsets are
code points with an exclusive end. Columns other than id and text are not read, except by `mask`, which keeps them.
"""

from __future__ import annotations

import hashlib
import math
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, map_arrow, materialise

KINDS = ("email", "ip", "card", "phone", "entity")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# A start inside a run of digits fails where the run's own start failed, and a shorter run never helps: so look behind, and never give back.
IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT, NOT_DIGIT = re.compile("[0-9]"), re.compile("[^0-9]+")
# Digits with at most two separators between them; possessive, so linear in the text.
NUMBER = re.compile(r"(?<![0-9])[0-9](?:[\x20().\-/]{0,2}[0-9])++")
MARKED = re.compile(r"\S*(?:@|[0-9])\S*")
# Fixed word lists: titles before a name, words that announce a number or an address, names of posts and not of people.
TITLES = r"(?:Mr|Mrs|Ms|Miss|Dr|Prof|Dear|Herr|Frau|Monsieur|Madame|Mme|Señor|Señora|Sr|Sra)"
CUES = re.compile(r"(?i)\b(?:tel|phone|fon|telefon|téléphone|teléfono|call|mobile|fax|card|visa|iban|account|konto|ip|host|server|mail|email|e-mail|contact|kontakt|correo)\b[^\w\n]{0,3}\Z")
POSTS = frozenset("info contact support admin sales office mail help team service press jobs noreply webmaster hello news kontakt".split())
TITLED = re.compile(rf"\b{TITLES}\.?\x20([^\W\d_]{{3,}})")
PIECE = re.compile(r"[A-Za-z]{4,}")
OUTER = ".,;:!?()[]{}<>\"'"
#: Fitted feature bits; then the marks of a node that no pattern can decide, a name, one that starts a sentence, one after a title.
BITS = 12
CUE = 1 << 10
OPEN, NAME, OPENS, AFTER_TITLE = (1 << BITS + k for k in range(4))
#: Log-odds of a name, of one that starts a sentence, after a title; of an undecided number, after a cue; of an observed entity.
NAME_PRIOR, OPENS_WEIGHT, TITLE_WEIGHT, NUMBER_PRIOR, CUE_WEIGHT, OBSERVED = 0.0, -0.5, 4.0, -1.0, 1.0, 8.0
#: Most that a coupling may be.
STRONGEST = 3.0


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) by kind as listed, then start."""
    out = []
    at, done = text.find("@"), 0
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            done = m.end()
            out.append((0, start, done))
        at = text.find("@", max(at + 1, done))
    for m in IP.finditer(text):
        if all(len(q := p.lstrip("0")) <= 3 and int(q or "0") <= 255 for p in m[0].split(".")):
            out.append((1, m.start(), m.end()))
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 16:
            digits = m[0].replace(" ", "").replace("-", "")
            if 16 <= len(digits) <= 19 and luhn(digits):
                out.append((2, m.start(), m.end()))
    if "+" in text:
        for m in PHONE.finditer(text):
            if 8 <= len(DIGIT.findall(m[0])) <= 15:
                out.append((3, m.start(), m.end()))
    return out


@dataclass
class Nodes:
    start: list[int]
    end: list[int]
    bits: list[int]
    base: list[bool]
    edges: list[tuple[int, int, int]]  # i, j, 0 chain or 1 skip


def number_bits(text: str, start: int, end: int) -> int:
    own = text[start:end]
    n = len(DIGIT.findall(own))
    at, plus = "@" in own and "." in own, own[0] == "+" or text[max(0, start - 1) : start] == "+"
    quad = own.count(".") == 3 and len(own) - n == 3
    return (
        ("@" in own)
        | ("." in own) << 1
        | (n >= 7) << 2
        | (n >= 10) << 3
        | (n >= 13) << 4
        | (n >= 16) << 5
        | plus << 6
        | any(c in own for c in " -()/") << 7
        | (own.lower() != own.upper()) << 8
        | quad << 9
        | CUE * (CUES.search(text, max(0, start - 24), start) is not None)
        | (n == len(own)) << 11
        | OPEN * (not (at or plus or quad or n >= 16))
    )


def keys_of(kind: int, own: str) -> set[str]:
    """What a node has in common with others like it. Kinds are those of base spans, or 4 for all other nodes."""
    if "@" in own:
        local = own.partition("@")[0].lower()
        return {"e" + own.lower(), "l" + local, *("n" + p for p in PIECE.findall(local) if p not in POSTS)}
    digits = NOT_DIGIT.sub("", own)
    if kind == 1 or len(digits) < 7:
        return {"t" + own.lower()}
    return {"d" + digits, "s" + digits[-7:]}


def names(text: str, spans: list[tuple[int, int, int]]) -> list[tuple[int, int, int, set[str]]]:
    """(start, end, bits, keys) of the document's name nodes, and of tokens that equal an e-mail's local part."""
    pieces, locals_, titled = set(), set(), {}
    for kind, s, e in spans:
        if kind == 0:
            local = text[s:e].partition("@")[0].lower()
            pieces |= {p for p in PIECE.findall(local) if p not in POSTS}
            if len(local) >= 5 and not local.isalpha():
                locals_.add(local)
    for m in TITLED.finditer(text):
        if m[1].istitle():
            titled[m.start(1)] = m[1].lower()
    wanted = pieces | set(titled.values())
    out: list[tuple[int, int, int, set[str]]] = []
    if wanted:
        any_of = re.compile(r"(?<![\w@.])(?:" + "|".join(sorted(map(re.escape, wanted), key=lambda x: (-len(x), x))) + r")(?![\w@])", re.IGNORECASE)
        found = [(m.start(), m.end(), m[0]) for m in any_of.finditer(text)]
        lower = {w for _, _, w in found if w.islower()}
        for s, e, w in found:
            if w.istitle() and w.lower() not in lower:
                opens = not text[:s].rstrip() if s < 200 else text[s - 2 : s] in (". ", "! ", "? ", ".\n") or text[s - 1 : s] == "\n"
                out.append((s, e, OPEN | NAME | OPENS * bool(opens) | AFTER_TITLE * (s in titled), {"n" + w.lower()}))
    if locals_:
        any_of = re.compile(r"(?<![\w@.+-])(?:" + "|".join(sorted(map(re.escape, locals_), key=lambda x: (-len(x), x))) + r")(?![\w@+-])", re.IGNORECASE)
        out += [(m.start(), m.end(), OPEN | NAME, {"l" + m[0].lower()}) for m in any_of.finditer(text)]
    return out


def numbers(text: str) -> list[tuple[int, int]]:
    """Ranges of digit runs and marked tokens that may be personal data."""
    out = []
    for m in NUMBER.finditer(text):
        n = len(DIGIT.findall(m[0]))
        if 7 <= n <= 19:
            out.append((m.start(), m.end()))
        elif n > 19:  # a row of numbers: each on its own
            out += [(m.start() + w.start(), m.start() + w.end()) for w in re.finditer(r"\S+", m[0]) if 7 <= len(DIGIT.findall(w[0])) <= 19]
    for m in MARKED.finditer(text) if "@" in text or out else ():
        bare = m[0].strip(OUTER)
        if "@" in bare or len(DIGIT.findall(bare)) >= 7:
            at = m.start() + len(m[0]) - len(m[0].lstrip(OUTER))
            out.append((at, at + len(bare)))
    return out


def candidates(text: str, spans: list[tuple[int, int, int]]) -> Nodes:
    nodes = Nodes([], [], [], [], [])
    if not spans and "@" not in text and not TITLED.search(text) and not NUMBER.search(text):
        return nodes
    found = [(s, e, 0, kind, True, None) for kind, s, e in spans]
    found += [(s, e, bits, 4, False, keys) for s, e, bits, keys in names(text, spans)]
    found += [(s, e, 0, 4, False, None) for s, e in numbers(text)]
    found.sort(key=lambda x: (x[0], not x[4], -x[1]))
    ends = 0  # of what is taken; base spans go before others that meet them
    based = sorted((s, e) for _, s, e in spans)
    k = 0
    first: dict[str, int] = {}
    latest: dict[str, int] = {}
    for s, e, bits, kind, base, keys in found:
        if not base:
            while k < len(based) and based[k][1] <= s:
                k += 1
            if s < ends or (k < len(based) and based[k][0] < e):
                continue
        i = len(nodes.start)
        own = text[s:e]
        near = i > 0 and 0 <= s - nodes.end[-1] <= 3 and "\n" not in text[nodes.end[-1] : s]
        if near:
            nodes.edges.append((i - 1, i, 0))
        nodes.start.append(s)
        nodes.end.append(e)
        nodes.base.append(base)
        nodes.bits.append(bits or number_bits(text, s, e))
        ends = max(ends, e)
        linked = set()
        for key in keys_of(kind, own) if keys is None else keys:
            for other in (first.get(key), latest.get(key)):
                if other is not None and other not in linked:
                    linked.add(other)
            first.setdefault(key, i)
            latest[key] = i
        nodes.edges += [(j, i, 1) for j in sorted(linked)]
    return nodes


def joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in spans)


SCAN = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, base string, starts array<int>, ends array<int>, bits array<int>, in_base array<boolean>, edges array<int>"


def scan(docs: DataFrame) -> DataFrame:
    """Base spans, and the graph of every document (edges flat: i, j, type)."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        cols: list[list] = [[] for _ in range(11)]
        for t in b.column("text"):
            text = t.as_py()
            spans = base_spans(text)
            n = candidates(text, spans)
            s = joined(spans)
            kinds = [k for k, _, _ in spans]
            row = (*(kinds.count(k) for k in range(4)), hashlib.sha256(s.encode()).hexdigest(), s, n.start, n.end, n.bits, n.base, [x for e in n.edges for x in e])
            for c, v in zip(cols, row, strict=True):
                c.append(v)
        ints = pa.list_(pa.int32())
        types = [pa.int64()] * 4 + [pa.string()] * 2 + [ints] * 3 + [pa.list_(pa.bool_()), ints]
        names = [x.split()[0] for x in SCAN.split(", ")]
        return pa.RecordBatch.from_arrays([b.column("doc_id"), *(pa.array(c, t) for c, t in zip(cols, types, strict=True))], names)

    return map_arrow(docs, run, SCAN)


@dataclass(frozen=True)
class Field:
    """Log-odds: of a feature pattern's bits, and couplings of chain and skip edges."""

    bias: float
    weights: tuple[float, ...]
    chain: float
    skip: float


def coupling(counts: dict[tuple[bool, bool], float], sure: float = 5.0, unsure: float = 0.5) -> float:
    """A quarter of the log odds ratio of equal against unequal labels, from 0 to STRONGEST; before any count the odds of
    a skip edge are a hundred to one for agreement, those of a chain edge even."""
    same = (counts.get((True, True), 0) + sure) * (counts.get((False, False), 0) + sure)
    apart = counts.get((True, False), 0) + counts.get((False, True), 0)
    return min(STRONGEST, max(0.0, 0.25 * math.log(same / (apart / 2 + unsure) ** 2)))


def fit(scanned: DataFrame, rounds: int = 300) -> Field:
    """Piecewise: logistic regression on counted feature patterns, couplings from counted label pairs, both of decided nodes."""
    nodes = scanned.select(F.explode(F.arrays_zip("bits", "in_base")).alias("n")).filter(F.col("n.bits") < OPEN).groupBy("n.bits", "n.in_base").count().collect()  # 2^13 rows at most
    flat = F.transform(
        F.sequence(F.lit(0), F.floor(F.size("edges") / 3).cast("int") - 1),
        lambda i: F.struct(
            F.get("edges", i * 3 + 2).alias("type"),
            F.get("in_base", F.get("edges", i * 3)).alias("a"),
            F.get("in_base", F.get("edges", i * 3 + 1)).alias("b"),
            F.greatest(F.get("bits", F.get("edges", i * 3)), F.get("bits", F.get("edges", i * 3 + 1))).alias("bits"),
        ),
    )
    pairs = scanned.filter(F.size("edges") > 0).select(F.explode(flat).alias("e")).filter(F.col("e.bits") < OPEN).groupBy("e.type", "e.a", "e.b").count().collect()  # 8 rows at most
    counted = [{(r["a"], r["b"]): r["count"] for r in pairs if r["type"] == kind} for kind in (0, 1)]
    couplings = [coupling(counted[0], 1.0, 1.0), coupling(counted[1])]
    if not nodes:
        return Field(-2.0, (0.0,) * BITS, *couplings)
    x = np.array([[r["bits"] >> k & 1 for k in range(BITS)] for r in nodes], float)
    y, n = np.array([float(r["in_base"]) for r in nodes]), np.array([float(r["count"]) for r in nodes])
    x = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(BITS + 1)
    for _ in range(rounds):  # Newton steps with a ridge
        p = 1 / (1 + np.exp(-x @ w))
        grad = x.T @ (n * (p - y)) + w
        step = np.linalg.solve((x * (n * p * (1 - p))[:, None]).T @ x + np.eye(BITS + 1), grad)
        w -= step * min(1.0, 2.0 / (np.abs(step).max() + 1e-9))
        if np.abs(step).max() < 1e-6:
            break
    return Field(float(w[-1]), tuple(map(float, w[:-1])), *couplings)


def unary(bits: np.ndarray, observed: np.ndarray, field: Field) -> np.ndarray:
    fitted = field.bias + np.array([bits >> k & 1 for k in range(BITS)]).T.reshape(-1, BITS) @ np.array(field.weights)
    named = NAME_PRIOR + OPENS_WEIGHT * (bits & OPENS > 0) + TITLE_WEIGHT * (bits & AFTER_TITLE > 0)
    number = NUMBER_PRIOR + CUE_WEIGHT * (bits & CUE > 0)
    return np.where(observed, OBSERVED, np.where(bits & NAME > 0, named, np.where(bits & OPEN > 0, number, fitted)))


def beliefs(bits: np.ndarray, observed: np.ndarray, edges: np.ndarray, field: Field, rounds: int = 40, close: float = 1e-4) -> np.ndarray:
    """Log-odds of `entity` after damped loopy message passing."""
    h = unary(bits, observed, field)
    if not len(edges):
        return h
    src, dst = np.concatenate([edges[:, 0], edges[:, 1]]), np.concatenate([edges[:, 1], edges[:, 0]])
    strength = np.tanh(np.tile(np.where(edges[:, 2] == 0, field.chain, field.skip), 2))
    m, back = np.zeros(len(src)), np.r_[len(edges) : 2 * len(edges), 0 : len(edges)]
    for _ in range(rounds):
        total = h + np.bincount(dst, m, len(h))
        new = 2 * np.arctanh(strength * np.tanh((total[src] - m[back]) / 2))
        moved = np.abs(new - m).max()
        m = 0.3 * m + 0.7 * new
        if moved < close:
            break
    return h + np.bincount(dst, m, len(h))


def added(starts: list[list[int]], ends: list[list[int]], bits: list[list[int]], base: list[list[bool]], edges: list[list[int]], field: Field, threshold: float = 1.0) -> list[list[tuple[int, int, int]]]:
    """The new spans of each document of a batch, from one graph that holds them all."""
    sizes = [len(x) for x in bits]
    first = np.concatenate([[0], np.cumsum(sizes)]).astype(int)
    all_edges = [np.array(e, int).reshape(-1, 3) + [o, o, 0] for e, o in zip(edges, first, strict=False) if e]
    inside = np.array([x for b in base for x in b], bool)
    z = beliefs(np.array([x for b in bits for x in b], int), inside, np.vstack(all_edges) if all_edges else np.zeros((0, 3), int), field)
    keep = (z > threshold) & ~inside
    return [[(4, s[i], e[i]) for i in range(n) if keep[o + i]] if n else [] for s, e, n, o in zip(starts, ends, sizes, first, strict=False)]


def annotate(scanned: DataFrame, field: Field) -> DataFrame:
    out = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_entity long"

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        new = added(*(b.column(c).to_pylist() for c in ("starts", "ends", "bits", "in_base", "edges")), field)
        spans = [",".join(x for x in (base, joined(n)) if x) for base, n in zip(b.column("base").to_pylist(), new, strict=True)]
        names = ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256"]
        return pa.RecordBatch.from_arrays([*(b.column(c) for c in names), pa.array(spans, pa.string()), pa.array([len(n) for n in new], pa.int64())], [*names, "spans", "n_entity"])

    return map_arrow(scanned, run, out)


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    scanned = materialise(scan(id_text(docs, id_col, text_col)))
    return annotate(scanned, fit(scanned))


def mask(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The same table with every span of `text_col` replaced by its kind in brackets; a null text stays null."""
    texts = docs.select(F.lit(0).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    counted = materialise(scan(texts).select("bits", "in_base", "edges").filter(F.size("bits") > 0))
    field, place = fit(counted), docs.columns.index(text_col)

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        texts = b.column(place).to_pylist()
        spans = [base_spans(t or "") for t in texts]
        nodes = [candidates(t or "", s) for t, s in zip(texts, spans, strict=True)]
        new = added([n.start for n in nodes], [n.end for n in nodes], [n.bits for n in nodes], [n.base for n in nodes], [[x for e in n.edges for x in e] for n in nodes], field)
        out = [t if t is None else replaced(t, s + a) for t, s, a in zip(texts, spans, new, strict=True)]
        return b.set_column(place, b.schema.field(place), pa.array(out, b.schema.field(place).type))

    return map_arrow(docs, run, docs.schema)


def replaced(text: str, spans: list[tuple[int, int, int]]) -> str:
    """Overlapping spans become one, named by the first of them."""
    out, at = [], 0
    for start, end, kind in sorted((s, e, k) for k, s, e in spans):
        if start >= at:
            out += [text[at:start], f"[{KINDS[kind].upper()}]"]
        at = max(at, end)
    return "".join([*out, text[at:]]) if out else text
