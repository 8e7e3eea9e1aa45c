"""SimHash near-duplicates by vantage-point partitions.

A text's fingerprint has a bit set where more than half of its shingles' 64-bit hashes have it. Distinct fingerprints are
first dealt by *block keys*: of b blocks of bits, two fingerprints that differ in `radius` bits or fewer have at least
b - radius in common, so one of the choices of so many blocks is a key that they share. b grows with the number of
fingerprints, which keeps the groups of a key small and the rows in proportion. A group that is still large (near copies
share most keys) is partitioned by Hamming distance to a vantage point of its own, one of its fingerprints: rings hold
about LARGE rows by the group's own distribution of distances, and a ring meets only those that the triangle inequality
lets come within the radius, each pair of rings a unit of work. Inside a unit a vantage-point tree, walked for both sides
at once, prunes ring pairs in the same way, down to blocks that are compared bit by bit. Every pair within the radius is
found; a unit reports a spanning forest of its links, never all pairs. Components over all units come from alternating star
contractions.

Null and empty texts have no words and fingerprint zero, linked like any other. Equal texts share a fingerprint and so a
component. An empty table gives no rows. Columns other than id and text are not read.

`deduplicated` takes near copies out by similarity: texts whose five-word shingles have a Jaccard similarity of 0.8 or more.
Such texts differ in some ten bits of their fingerprints, more than any exact search of 64 bits can reach, so candidates
are the links of five-word fingerprints and, beside them, texts that share all least hashes of one of twenty bands (two of
similarity 0.8 miss every band once in about 3,000 pairs, more similar ones less often). Texts joined by candidates, each to
one centre of its key, make a coarse group, and inside a group all pairs are compared exactly, by shared bits of shingle
sets. A group that one task cannot hold is compared key by key instead, and a key that it cannot hold, block by block.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import id_text, map_arrow, materialise, release

SEED, RADIUS, SHINGLE = 42, 4, 4
#: Hashes whose bits are counted at once, fingerprints of a ring, most rings of a group, rows of a unit without a tree, pairs compared at once.
CHUNK, LARGE, RINGS, SMALL, PAIRS = 1 << 17, 8192, 64, 64, 1 << 20
#: Cost of a dealt row in comparisons, for the choice of block keys.
ROW_COST = 1000
#: Near copies to be taken out: words of a shingle, least Jaccard similarity, bands of least hashes, hashes of a band.
COPY_SHINGLE, SIMILAR, BANDS, ROWS = 5, 0.8, 20, 5
#: Texts and shingles of a unit in which all pairs are compared; columns of its bit matrix at once.
UNIT_TEXTS, UNIT_SHINGLES, COLUMNS = 4096, 1 << 21, 1 << 15


def majority(hashes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Fingerprints of consecutive runs of hashes, none of them empty."""
    bits = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    ones = np.add.reduceat(bits, np.cumsum(sizes) - sizes, axis=0, dtype=np.int32)
    return np.packbits(2 * ones > sizes[:, None], axis=1, bitorder="little").view("<u8").ravel()


def fingerprint_array(texts: list[str], shingle: int = SHINGLE) -> np.ndarray:
    out = np.zeros(len(texts), np.uint64)
    hashes: list[int] = []
    owners: list[int] = []
    sizes: list[int] = []

    def settle() -> None:
        if owners:
            out[owners] = majority(np.array(hashes, np.uint64), np.array(sizes))
        hashes.clear()
        owners.clear()
        sizes.clear()

    digest = xxhash.xxh64_intdigest
    for i, text in enumerate(texts):
        words = text.encode().lower().split()  # of bytes: A-Z only, and the six white-space characters
        if not words:
            continue
        own = [digest(b" ".join(words[k : k + shingle]), SEED) for k in range(max(1, len(words) - shingle + 1))]
        hashes += own
        owners.append(i)
        sizes.append(len(own))
        if len(hashes) >= CHUNK:
            settle()
    settle()
    return out


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed 64-bit integer."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        fp = fingerprint_array(b.column("text").to_pylist(), shingle).view(np.int64)
        return pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(fp)], ["doc_id", "fp"])

    return map_arrow(id_text(docs, id_col, text_col), run, "doc_id long, fp long")


def vantage_point(k: int) -> int:
    return xxhash.xxh64_intdigest(f"vantage point {k}", SEED)


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


class Forest:
    """Union-find over positions, by vectorised hooking of larger roots under smaller ones."""

    def __init__(self, n: int):
        self.root = np.arange(n)

    def link(self, a: np.ndarray, b: np.ndarray) -> None:
        while True:
            ra, rb = self.root[a], self.root[b]
            apart = ra != rb
            if not apart.any():
                return
            a, b, ra, rb = a[apart], b[apart], ra[apart], rb[apart]
            np.minimum.at(self.root, np.maximum(ra, rb), np.minimum(ra, rb))
            while True:
                up = self.root[self.root]
                if (up == self.root).all():
                    break
                self.root = up


def close_forest(fp: np.ndarray, side: np.ndarray, radius: int = RADIUS) -> np.ndarray:
    """Root position of each fingerprint after linking all pairs within the radius: of one side, or where there are two
    sides, all pairs across."""
    forest = Forest(len(fp))
    left, right = np.flatnonzero(side), np.flatnonzero(~side)
    todo = [(left, right, False, 1000)] if len(left) and len(right) else [(np.arange(len(fp)),) * 2 + (True, 1000)]
    while todo:
        a, b, same, level = todo.pop()
        if not len(a) or not len(b):
            continue
        if len(a) * len(b) <= 2 * PAIRS or level >= 1012:
            step = max(1, PAIRS // len(b))
            for k in range(0, len(a), step):
                rows = a[k : k + step]
                hit = np.bitwise_count(fp[rows][:, None] ^ fp[b][None, :]) <= radius
                x, y = np.nonzero(hit)
                if len(x) > (len(rows) if same else 0):
                    forest.link(rows[x], b[y])
            continue
        eye = np.uint64(vantage_point(level))
        da = np.bitwise_count(fp[a] ^ eye)
        db = da if same else np.bitwise_count(fp[b] ^ eye)
        rings_a = {int(d): a[da == d] for d in np.unique(da)}
        rings_b = rings_a if same else {int(d): b[db == d] for d in np.unique(db)}
        for i, ra in rings_a.items():
            for j in range(i if same else i - radius, i + radius + 1):
                if j in rings_b:  # else |d(x,eye) - d(y,eye)| > radius for all of them
                    todo.append((ra, rings_b[j], same and i == j, level + 1))
    return forest.root


def block_masks(n: int, radius: int = RADIUS) -> list[int]:
    """Masks of bits, so that any two fingerprints within the radius are equal under one of them: the choices of b - radius
    of b blocks, with the b that costs n fingerprints the least rows and comparisons."""
    best: tuple[float, list[int]] | None = None
    for b in range(radius + 1, min(64, radius + 4) + 1):
        cuts = [round(64 * k / b) for k in range(b + 1)]
        blocks = [(1 << hi) - (1 << lo) for lo, hi in itertools.pairwise(cuts)]
        masks = [sum(c) for c in itertools.combinations(blocks, b - radius)]
        cost = sum(ROW_COST + n / 2.0 ** m.bit_count() for m in masks)
        if best is None or cost < best[0]:
            best = cost, masks
    return best[1] if best else [0]


def dealt(distinct: DataFrame, n: int, radius: int = RADIUS) -> DataFrame:
    """(combo, key, i, j, fp, own): units of work, i = j = own = 0 for a whole group, else pairs of its rings."""
    masks = F.array(*[F.struct(F.lit(k).alias("combo"), F.lit(signed(m)).alias("mask")) for k, m in enumerate(block_masks(n, radius))])
    keyed = distinct.select("fp", F.explode(masks).alias("m")).select("fp", "m.combo", F.col("fp").bitwiseAND(F.col("m.mask")).alias("key"))
    group = ["combo", "key"]
    large = keyed.groupBy(*group).agg(F.count("*").alias("n"), F.min_by("fp", F.xxhash64("fp")).alias("eye")).filter(F.col("n") > LARGE)
    large = materialise(large.select(*group, "eye", F.greatest(F.lit(LARGE), F.ceil(F.col("n") / RINGS)).alias("share")))
    zero = F.lit(0)
    small = keyed.join(large.select(*group), group, "left_anti").select(*group, zero.alias("i"), zero.alias("j"), "fp", zero.alias("own"))
    if large.isEmpty():
        return small
    far = keyed.join(large, group).withColumn("d", F.bit_count(F.col("fp").bitwiseXOR(F.col("eye"))).cast("long"))
    by_distance = Window.partitionBy(*group).orderBy("d")
    near = by_distance.rangeBetween(-radius, radius)
    sums = far.groupBy(*group, "share", "d").agg(F.count("*").alias("c")).withColumn("upto", F.sum("c").over(by_distance))  # 65 rows of a group at most
    rings = sums.select(*group, "d", F.floor((F.col("upto") - F.col("c")) / F.col("share")).cast("int").alias("lo"), F.floor((F.col("upto") - 1) / F.col("share")).cast("int").alias("hi"))
    rings = materialise(rings.withColumns({"near_lo": F.min("lo").over(near), "near_hi": F.max("hi").over(near)}))
    own = (F.col("lo") + F.pmod(F.xxhash64("fp"), F.col("hi") - F.col("lo") + 1)).cast("int")
    placed = far.select(*group, "d", "fp").join(rings, [*group, "d"]).select(*group, "fp", own.alias("own"), F.explode(F.sequence("near_lo", "near_hi")).alias("other"))
    return small.unionByName(placed.select(*group, F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "fp", "own"))


def links(distinct: DataFrame, n: int, radius: int = RADIUS) -> DataFrame:
    """(a, b): a spanning forest, unit by unit, of all links between distinct fingerprints (column fp)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in itertools.chain(batches, (None,)):
            if b is not None and not b.num_rows:
                continue
            whole = pa.Table.from_batches([*held, b] if b is not None else held) if held or b is not None else None
            if whole is None or not whole.num_rows:
                return
            combo, key, i, j, fp, own = (whole.column(c).to_numpy() for c in ("combo", "key", "i", "j", "fp", "own"))
            new = np.concatenate([[True], (key[1:] != key[:-1]) | (combo[1:] != combo[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])])
            first = np.flatnonzero(new)
            end = len(fp)
            held = []
            if b is not None:  # the last unit may go on
                end = int(first[-1])
                held = [x for x in whole.slice(end).combine_chunks().to_batches()]
                first = first[:-1]
            if len(first):
                yield from out(unit_links(fp[:end].view(np.uint64), first, own[:end] == i[:end], radius))

    def out(pairs: tuple[np.ndarray, np.ndarray]) -> list[pa.RecordBatch]:
        return [pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)) for x in pairs], ["a", "b"])] if len(pairs[0]) else []

    units = dealt(distinct, n, radius)
    return units.repartition("combo", "key", "i", "j").sortWithinPartitions("combo", "key", "i", "j").mapInArrow(run, "a long, b long")


def unit_links(fp: np.ndarray, first: np.ndarray, side: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links (a, b) of a spanning forest for each unit; units lie one after another from places `first`."""
    size = np.diff(np.append(first, len(fp)))
    left, right = [], []
    for k in np.flatnonzero(size > SMALL):
        own = slice(first[k], first[k] + size[k])
        root = close_forest(fp[own], side[own], radius)
        at = np.flatnonzero(root != np.arange(len(root)))
        left.append(fp[own][root[at]])
        right.append(fp[own][at])
    # Small units all together: each fingerprint against the next ones of its unit.
    left_over = np.repeat(first + size, size) - np.arange(len(fp))
    left_over[np.repeat(size > SMALL, size)] = 0
    forest = Forest(len(fp))
    for step in range(1, SMALL):
        at = np.flatnonzero(left_over > step)
        if not len(at):
            break
        hit = at[np.bitwise_count(fp[at] ^ fp[at + step]) <= radius]
        if len(hit):
            forest.link(hit, hit + step)
    at = np.flatnonzero(forest.root != np.arange(len(fp)))
    return np.concatenate([*left, fp[forest.root[at]]]), np.concatenate([*right, fp[at]])


def contracted(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of an edge, root being the least node of its component: alternating large and small
    stars until nothing changes. Each round is checkpointed in the shared folder."""
    edges = materialise(edges.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    mark = None
    for _ in range(max_rounds):
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").filter("b > a").select(F.col("m").alias("a"), "b").filter("a <> b").distinct()
        low = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(low, "b").select("m", F.explode(F.array("a", "b")).alias("b")).filter("m <> b").select(F.col("m").alias("a"), "b").distinct()
        before, edges = edges, materialise(small)
        release(before)
        now = edges.agg(F.count("*"), F.sum(F.pmod(F.xxhash64("a", "b"), F.lit(1 << 40)))).first()
        if tuple(now) == mark:
            break
        mark = tuple(now)
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("b").alias("node"), F.col("a").alias("root")).union(edges.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())


def components(docs: DataFrame, radius: int = RADIUS, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp, component_id): the least doc_id that links reach, itself included."""
    own = materialise(fingerprints(docs, id_col, text_col, shingle))
    distinct = materialise(own.groupBy("fp").agg(F.min("doc_id").alias("first")))
    tied = materialise(contracted(links(distinct.select("fp"), distinct.count(), radius)))
    with_first = tied.join(distinct, tied["node"] == distinct["fp"]).select("node", "root", "first")
    least = with_first.groupBy("root").agg(F.min("first").alias("component_id"))
    label = tied.join(least, "root").select(F.col("node").alias("fp"), "component_id")
    by_fp = distinct.join(label, "fp", "left").select("fp", F.coalesce("component_id", "first").alias("component_id"))
    return own.join(by_fp, "fp").select("doc_id", "fp", "component_id")


def hexadecimal(fp: Column) -> Column:
    return F.lpad(F.lower(F.hex(fp)), 16, "0")


def shingle_set(text: str, shingle: int = COPY_SHINGLE) -> np.ndarray:
    """Distinct hashes of the shingles, ascending; a text without words has that of no word."""
    words = text.encode().lower().split()
    return np.unique(np.array([xxhash.xxh64_intdigest(b" ".join(words[k : k + shingle]), SEED) for k in range(max(1, len(words) - shingle + 1))], np.uint64))


def band_keys(sets: list[np.ndarray]) -> np.ndarray:
    """(sets x BANDS): one integer for the ROWS least hashes of each band."""
    n = np.array([len(s) for s in sets])
    flat, first = np.concatenate(sets), np.cumsum(n) - n
    keys = np.empty((len(sets), BANDS), np.uint64)
    for b in range(BANDS):
        key = np.full(len(sets), b + 1, np.uint64)
        for r in range(ROWS):
            odd = np.uint64(xxhash.xxh64_intdigest(f"least hash {b * ROWS + r}", SEED) | 1)
            key = (key ^ np.minimum.reduceat(flat * odd, first)) * np.uint64(0x9E3779B97F4A7C15)
            key ^= key >> np.uint64(32)
        keys[:, b] = key
    return keys


def sketched(docs: DataFrame) -> DataFrame:
    """(doc_id, text_hash, node, n, fp, keys) of (doc_id, text): node stands for the set of shingles, n is its size, fp its
    fingerprint."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        nodes, sizes, keys, prints, held = [], [], [], [], []

        def settle() -> None:
            if held:
                keys.append(band_keys(held))
                prints.append(majority(np.concatenate(held), np.array(list(map(len, held)))))
                held.clear()

        waiting = 0
        for text in b.column("text").to_pylist():
            own = shingle_set(text)
            held.append(own)
            nodes.append(xxhash.xxh3_64_intdigest(own.tobytes()))
            sizes.append(len(own))
            waiting += len(own)
            if waiting >= CHUNK or len(held) >= 256:
                settle()
                waiting = 0
        settle()
        flat = pa.array(np.concatenate(keys).view(np.int64).ravel())
        lists = pa.ListArray.from_arrays(pa.array(np.arange(len(nodes) + 1) * BANDS, pa.int32()), flat)
        numbers = [np.array(nodes, np.uint64).view(np.int64), np.array(sizes, np.int32), np.concatenate(prints).view(np.int64)]
        return pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("text_hash"), *map(pa.array, numbers), lists], ["doc_id", "text_hash", "node", "n", "fp", "keys"])

    return map_arrow(docs.select("doc_id", "text", F.xxhash64("text").alias("text_hash")), run, "doc_id long, text_hash long, node long, n int, fp long, keys array<long>")


def centred(of: DataFrame, key: str) -> DataFrame:
    """(a, b): each node of a key and the key's least node."""
    least = of.groupBy(key).agg(F.min("node").alias("a"), F.max("node").alias("most")).filter("a < most").select(key, "a")
    return of.join(least, key).filter("node > a").select("a", F.col("node").alias("b"))


def close_sets(sets: list[np.ndarray], side: np.ndarray | None = None, similar: float = SIMILAR) -> np.ndarray:
    """Root position of each set after linking all pairs of the similarity or more; with `side`, pairs across only. A set's
    members that others share are bits of its row, and a pair shares the bits that both rows have."""
    n = np.array([len(x) for x in sets])
    order = np.argsort(n, kind="stable")
    forest, size = Forest(len(sets)), n[order]
    flat = np.concatenate([sets[k] for k in order])
    values, column, count = np.unique(flat, return_inverse=True, return_counts=True)
    rank = np.cumsum(count > 1) - 1
    several = count[column] > 1
    row, column = np.repeat(np.arange(len(sets)), size)[several], rank[column[several]]
    ends = np.searchsorted(size, size / similar + 1e-9, "right")  # beyond, a set is too large to be similar
    shared = [np.zeros(max(0, e - i - 1), np.int64) for i, e in enumerate(ends)]
    by_column = np.argsort(column, kind="stable")
    row, column = row[by_column], column[by_column]
    for start in range(0, int(rank[-1]) + 1, COLUMNS):
        at = slice(*np.searchsorted(column, [start, start + COLUMNS]))
        bits = np.zeros((len(sets), -(-min(COLUMNS, int(rank[-1]) + 1 - start) // 64)), np.uint64)
        own = column[at] - start
        np.bitwise_or.at(bits, (row[at], own >> 6), np.uint64(1) << (own & 63).astype(np.uint64))
        for i, e in enumerate(ends):
            if e > i + 1:
                shared[i] += np.bitwise_count(bits[i] & bits[i + 1 : e]).sum(1, dtype=np.int64)
    for i, both in enumerate(shared):
        j = np.flatnonzero(both >= similar * (size[i] + size[i + 1 : ends[i]] - both) - 1e-9) + i + 1
        if side is not None:
            j = j[side[order[j]] != side[order[i]]]
        if len(j):
            forest.link(np.full(len(j), order[i]), order[j])
    return forest.root


def coarse_groups(distinct: DataFrame) -> DataFrame:
    """(node, root) of the nodes that candidates join."""
    by_band = centred(distinct.select("node", F.explode("keys").alias("key")), "key")
    by_print = centred(distinct.select("node", "fp"), "fp")
    prints = materialise(distinct.groupBy("fp").agg(F.min("node").alias("node")))
    near = links(prints.select("fp"), prints.count())
    ends = near.join(prints.select(F.col("fp").alias("a"), F.col("node").alias("x")), "a").join(prints.select(F.col("fp").alias("b"), F.col("node").alias("y")), "b")
    return contracted(by_band.union(by_print).union(ends.select(F.col("x").alias("a"), F.col("y").alias("b"))))


def compared_units(distinct: DataFrame) -> DataFrame:
    """(unit, i, j, own, node): a coarse group that a task can hold is a unit, i = j = own = 0; the others are units key by
    key, large keys by pairs of blocks."""
    group = materialise(coarse_groups(distinct).join(distinct.select("node", "n"), "node"))
    sized = group.groupBy("root").agg(F.count("*").alias("texts"), F.sum("n").alias("shingles"))
    fits = (F.col("texts") <= UNIT_TEXTS) & (F.col("shingles") <= UNIT_SHINGLES)
    zero = F.lit(0)
    whole = group.join(sized.filter(fits).select("root"), "root").select(F.col("root").alias("unit"), zero.alias("i"), zero.alias("j"), zero.alias("own"), "node")
    large = materialise(group.join(sized.filter(~fits).select("root"), "root").select("node", "n"))
    if large.isEmpty():
        return whole
    # A band's key, and a fingerprint's exact block keys: what any two candidates have in common.
    prints = distinct.join(large.select("node"), "node").select("node", "n", "fp", "keys")
    masks = F.array(*[F.struct(F.lit(k).alias("combo"), F.lit(signed(m)).alias("mask")) for k, m in enumerate(block_masks(prints.count()))])
    by_print = prints.select("node", "n", "fp", F.explode(masks).alias("m")).select("node", "n", F.xxhash64("m.combo", F.col("fp").bitwiseAND(F.col("m.mask"))).alias("unit"))
    keyed = materialise(prints.select("node", "n", F.explode("keys").alias("unit")).union(by_print.select("node", "n", "unit")))
    several = keyed.groupBy("unit").agg(F.count("*").alias("texts"), F.sum("n").alias("shingles")).filter("texts > 1")
    blocks = F.greatest(F.ceil(F.col("texts") * 2 / UNIT_TEXTS), F.ceil(F.col("shingles") * 2 / UNIT_SHINGLES)).cast("int")
    placed = keyed.join(several.select("unit", F.when(fits, 1).otherwise(blocks).alias("blocks")), "unit")
    placed = placed.withColumn("own", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(zero, F.col("blocks") - 1)))
    return whole.unionByName(placed.select("unit", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "node"))


def similar_links(own: DataFrame, docs: DataFrame) -> DataFrame:
    """(a, b): of each unit a spanning forest of the links between nodes at least SIMILAR."""
    distinct = materialise(own.groupBy("node").agg(F.min(F.struct("doc_id", "text_hash")).alias("of"), F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("keys").alias("keys")))
    units = materialise(compared_units(distinct))
    wanted = distinct.join(units.select("node").distinct(), "node").select("node", F.col("of.doc_id").alias("doc_id"), F.col("of.text_hash").alias("text_hash"))
    texts = docs.withColumn("text_hash", F.xxhash64("text")).join(wanted, ["doc_id", "text_hash"]).select("node", "text").dropDuplicates(["node"])
    dealt_out = units.join(texts, "node").select("unit", "i", "j", "own", "node", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unit, nodes, sets, sides = None, [], [], []

        def settle() -> list[pa.RecordBatch]:
            if len(sets) < 2:
                return []
            side = np.array(sides)
            root = close_sets(sets, side if side.any() and not side.all() else None)
            at = np.flatnonzero(root != np.arange(len(root)))
            ids = np.array(nodes, np.int64)
            return [pa.RecordBatch.from_arrays([pa.array(ids[root[at]]), pa.array(ids[at])], ["a", "b"])] if len(at) else []

        for b in batches:
            for u, i, j, o, node, text in zip(*(b.column(c).to_pylist() for c in ("unit", "i", "j", "own", "node", "text")), strict=True):
                if (u, i, j) != unit:
                    yield from settle()
                    unit = u, i, j
                    for x in (nodes, sets, sides):
                        x.clear()
                nodes.append(node)
                sets.append(shingle_set(text))
                sides.append(o == i)
        yield from settle()

    return dealt_out.repartition("unit", "i", "j").sortWithinPartitions("unit", "i", "j").mapInArrow(run, "a long, b long")


def copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, component_id): the least doc_id that links of similarity SIMILAR or more reach, itself included."""
    texts = id_text(docs, id_col, text_col)
    own = materialise(sketched(texts))
    first = own.groupBy("node").agg(F.min("doc_id").alias("first"))
    tied = materialise(contracted(similar_links(own, texts)))
    least = tied.join(first, "node").groupBy("root").agg(F.min("first").alias("component_id"))
    label = tied.join(least, "root").select("node", "component_id")
    by_node = first.join(label, "node", "left").select("node", F.coalesce("component_id", "first").alias("component_id"))
    return own.select("doc_id", "node").join(by_node, "node").select("doc_id", "component_id")


def deduplicated(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows whose id is the least among their near copies', with all their columns. Near copies share at least SIMILAR
    of their five-word shingles, by exact Jaccard; links chain. Rows without an id cannot be told apart and stay; rows that
    share an id are one document and stay or go together."""
    named = docs.filter(docs[id_col].isNotNull())
    keep = copies(named, id_col, text_col).filter("doc_id = component_id").select(F.col("doc_id").alias("__keep"))
    return named.join(keep, named[id_col] == keep["__keep"], "left_semi").unionByName(docs.filter(docs[id_col].isNull()))
