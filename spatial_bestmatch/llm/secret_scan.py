"""Secrets, judged by how widely a value is owned.

Each whole text is searched for assignments to secret names, access keys and hexadecimal runs (base spans), and for other
opaque strings: 20 or more characters of letters and digits with high entropy. Every candidate value is hashed; distinct
repositories and owners are counted for each hash over the whole corpus. A value with `example_owners` owners or more is
a widely copied example, any other looks live. Live opaque strings are added as spans; base spans always stay. `verdicts`
tells for every candidate, base or opaque, which of the two it is.

A value that a third of all rows hold costs no task more than any other: owners are counted after partial sums, and the
verdicts of the values with a thousandth of all candidates or more, a thousand at most, are broadcast.

A null or empty text has no spans. A missing repository or owner counts as the row's own. Repeated rows of one owner
count once. An empty table gives an empty result; columns other than the named four are not read.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import map_arrow, materialise

KINDS = ("assign", "access", "hex", "opaque")
# Fixed patterns.
NAMES = ("password", "passwd", "secret", "token", "apikey", "api_key")
ASSIGN = re.compile(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")  # a run too short as a whole has no longer part
OPAQUE = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
#: Share of all candidates, as one in so many, from which a value counts as hot; no more values than this can reach it.
HOT = 1000


def looks_opaque(value: str, bits: float = 3.0, least: int = 4) -> bool:
    """Letters and digits, `least` of both, and so many bits a character."""
    digits, letters = sum(map(str.isdigit, value)), sum(map(str.isalpha, value))
    if digits < least or letters < least:
        return False
    n = len(value)
    return -sum(k / n * math.log2(k / n) for k in Counter(value).values()) >= bits


def candidates(text: str) -> list[tuple[int, int, int, str]]:
    """(kind, start, end, value): base spans by start and then kind, the opaque ones last."""
    out = []
    lower = text.lower()
    if any(n in lower for n in NAMES):
        out += [(0, m.start(), m.end(), m[2]) for m in ASSIGN.finditer(text) if len(m[2]) >= 12]
    if "AKIA" in text:
        out += [(1, m.start(), m.end(), m[0]) for m in ACCESS.finditer(text) if len(m[0]) >= 18]
    out += [(2, m.start(), m.end(), m[0]) for m in HEX.finditer(text)]
    out.sort(key=lambda x: (x[1], x[0]))
    taken, k, extra = sorted((s, e) for _, s, e, _ in out), 0, []
    for m in OPAQUE.finditer(text):
        while k < len(taken) and taken[k][1] <= m.start():
            k += 1
        if not (k < len(taken) and taken[k][0] < m.end()) and looks_opaque(m[0]):
            extra.append((3, m.start(), m.end(), m[0]))
    return out + extra


SCAN = "row long, doc_id long, repo string, owner string, n_assign long, n_access long, n_hex long, base_sha256 string, base string, found array<struct<kind:int,start:int,stop:int,key:string>>"


def scan(docs: DataFrame, repo: Column, owner: Column, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row for each row of `docs`, numbered by `row`: the numbers hold only once the result is written."""
    row = F.monotonically_increasing_id()
    own = F.concat(F.lit("row "), F.col("row").cast("string"))
    df = docs.select(row.alias("row"), F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), repo.cast("string").alias("repo"), owner.cast("string").alias("owner"))
    df = df.select("row", "doc_id", "text", F.coalesce("repo", own).alias("repo"), F.coalesce("owner", own).alias("owner"))
    item = pa.struct([("kind", pa.int32()), ("start", pa.int32()), ("stop", pa.int32()), ("key", pa.string())])

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        counts: list[list[int]] = [[], [], []]
        hashes, bases, found = [], [], []
        for t in b.column("text"):
            got = candidates(t.as_py())
            base = ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e, _ in got if k < 3)
            for k in range(3):
                counts[k].append(sum(x[0] == k for x in got))
            hashes.append(hashlib.sha256(base.encode()).hexdigest())
            bases.append(base)
            found.append([{"kind": k, "start": s, "stop": e, "key": hashlib.sha256(v.encode()).hexdigest()[:32]} for k, s, e, v in got])
        arrays = [*(b.column(c) for c in ("row", "doc_id", "repo", "owner")), *(pa.array(c, pa.int64()) for c in counts), pa.array(hashes, pa.string()), pa.array(bases, pa.string()), pa.array(found, pa.list_(item))]
        return pa.RecordBatch.from_arrays(arrays, [x.split()[0] for x in SCAN.split(", ", 9)])

    return map_arrow(df, run, SCAN)


def ownership(scanned: DataFrame) -> DataFrame:
    """(key, n_repos, n_owners, n) of every candidate value, n its occurrences; those of one repository are merged before any
    shuffle by key."""
    each = scanned.filter(F.size("found") > 0).select("repo", "owner", F.explode(F.transform("found", lambda x: x["key"])).alias("key")).groupBy("key", "owner", "repo").agg(F.count("*").alias("n"))
    owners = each.groupBy("key", "owner").agg(F.sum("n").alias("n")).groupBy("key").agg(F.count("*").alias("n_owners"), F.sum("n").alias("n"))
    repos = each.groupBy("key", "repo").agg(F.lit(1).alias("one")).groupBy("key").agg(F.count("*").alias("n_repos"))
    return owners.join(repos, "key")


def find(docs: DataFrame, repo: Column, owner: Column, example_owners: int = 3) -> DataFrame:
    """(doc_id, counts, base_sha256, spans, verdicts, n_live, n_example, max_owners, max_repos) for every row."""
    scanned = materialise(scan(docs, repo, owner))
    owned = materialise(ownership(scanned))
    total = owned.agg(F.sum("n")).first()[0] or 0
    hot = F.col("n") * HOT >= F.lit(total)
    having = scanned.filter(F.size("found") > 0)
    each = having.select("row", F.explode("found").alias("x")).select("row", "x.*")
    common = F.broadcast(owned.filter(hot).select("key", F.struct("n_owners", "n_repos").alias("common")))  # HOT rows at most
    marked = each.join(common, "key", "left")
    rare = marked.filter(F.col("common").isNull()).drop("common").join(owned.filter(~hot).select("key", "n_owners", "n_repos"), "key")
    judged = rare.unionByName(marked.filter(F.col("common").isNotNull()).select("row", "kind", "start", "stop", "key", "common.*"))
    live = F.col("n_owners") < example_owners
    told = judged.groupBy("row").agg(
        F.sort_array(F.collect_list(F.struct("kind", "start", "stop", live.alias("live")))).alias("all"),
        F.count_if(live).alias("n_live"),
        F.count_if(~live).alias("n_example"),
        F.max("n_owners").alias("max_owners"),
        F.max("n_repos").alias("max_repos"),
    )
    base = ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256"]
    kind = lambda x: F.get(F.array(*map(F.lit, KINDS)), x["kind"])
    extra = F.filter("all", lambda x: (x["kind"] == 3) & x["live"])
    more = F.array_join(F.transform(extra, lambda x: F.concat_ws(":", kind(x), x["start"], x["stop"])), ",")
    spans = F.concat_ws(",", F.when(F.col("base") != "", F.col("base")), F.when(F.size(extra) > 0, more))
    verdicts = F.array_join(F.transform("all", lambda x: F.concat_ws(":", kind(x), x["start"], x["stop"], F.when(x["live"], "live").otherwise("example"))), ",")
    full = having.join(told, "row").select(*base, spans.alias("spans"), verdicts.alias("verdicts"), "n_live", "n_example", "max_owners", "max_repos")
    zero = [F.lit(0).cast("long").alias(c) for c in ("n_live", "n_example", "max_owners", "max_repos")]
    return full.unionByName(scanned.filter(F.size("found") == 0).select(*base, F.lit("").alias("spans"), F.lit("").alias("verdicts"), *zero))
