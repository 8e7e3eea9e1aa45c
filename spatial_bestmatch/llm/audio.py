"""Chroma fingerprints of recordings in a media column, and their alignment.

A recording is PCM sound in a binary or string column (a string's bytes are taken as they are). Short overlapping frames
give power spectra, folded into twelve pitch classes; over sixteen frames at a time, sixteen filters compare the sums of
areas of that picture, read off its integral image, and each gives two bits: a 32-bit integer per place.

Two recordings are linked if at some offset VOTES or more of their integers are equal, they overlap in OVERLAP or more, and
the share of differing bits over the whole overlap is at most ERROR. Links are found in two steps. Each integer has one centre,
the recording of least id that has it; every other recording's k-th place of it votes for the k-th one there, and offsets with
enough votes are verified. Their number follows that of the integers and not the square of a group's size. Then offset histograms are made of all common integers, at all their places, between recordings whose classes still differ, and
every offset with enough votes is verified. So the classes are those of all links; links inside a class
of the first step are not listed.

A null or empty recording has no integers and is a class of its own. A recording shorter than LEAST samples is played over
and over up to that length, so it has integers too, and a loop of another short one may be its copy. Recordings with equal
bytes, and then those with equal fingerprints, are collapsed first and aligned at offset zero. Repeated ids are
treated as one recording each row. An empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import map_arrow, materialise
from .simhash import contracted

#: Samples a second, samples of a frame and between frames, frames under a filter, frames handled at once.
RATE, FRAME, HOP, SPAN, CHUNK = 8000, 256, 64, 16, 1 << 14
#: Votes of a peak, integers of an overlap, and share of differing bits that an alignment needs.
VOTES, OVERLAP, ERROR = 2, 4, 0.2
#: Places of one integer that a task compares with all of its places.
PART = 2048
#: Samples for twice as many integers as an overlap needs.
LEAST = FRAME + (SPAN - 1 + 2 * OVERLAP - 1) * HOP


def pitch_classes() -> np.ndarray:
    """(bins x 12) fold of the spectrum from about 60 to 3,500 Hz."""
    f = np.arange(FRAME // 2 + 1) * RATE / FRAME
    use = (f >= 60) & (f <= 3500)
    out = np.zeros((len(f), 12), np.float32)
    out[np.flatnonzero(use), np.round(12 * np.log2(f[use] / 440)).astype(int) % 12] = 1
    return out


def filters() -> list[tuple[int, int, int, int]]:
    """(kind, lowest class, height, width): kinds are sum, halves in time, halves in pitch, both, middle in time, middle in
    pitch; sixteen of them over all heights."""
    out = []
    for k in range(16):
        kind = k % 6
        height = (3, 6, 4, 6, 4, 9)[kind] if k < 6 else (2, 4, 6, 4, 3, 6)[kind] if k < 12 else (4, 3, 8, 8)[kind]
        width = (16, 8, 12, 16, 15, 12)[kind] if k < 12 else (8, 16, 6, 8)[kind]
        out.append((kind, (5 * k) % (13 - height), height, width))
    return out


FOLD, FILTERS, WINDOW = pitch_classes(), filters(), np.hanning(FRAME).astype(np.float32)
LEVELS = (-0.15, 0.0, 0.15)
GRAY = np.array([0, 1, 3, 2], np.uint32)


def samples(raw: bytes, width: int = 1) -> np.ndarray:
    """Unsigned 8-bit or little-endian signed 16-bit mono."""
    if width == 2:
        return np.frombuffer(raw[: len(raw) // 2 * 2], "<i2").astype(np.float32)
    return np.frombuffer(raw, np.uint8).astype(np.float32) - 128


def fingerprints(recordings: list[np.ndarray]) -> list[np.ndarray]:
    """The integers of each recording, all worked out together."""
    recordings = [np.resize(x, LEAST) if 0 < len(x) < LEAST else x for x in recordings]
    counts = np.array([max(0, (len(x) - FRAME) // HOP + 1) for x in recordings])
    counts[counts < SPAN] = 0
    n = int(counts.sum())
    if not n:
        return [np.zeros(0, np.uint32) for _ in recordings]
    kept = [x for x, c in zip(recordings, counts, strict=True) if c]
    sizes = np.array([len(x) for x in kept])
    own = counts[counts > 0]
    flat, first = np.concatenate(kept), np.cumsum(sizes) - sizes
    start = np.repeat(first - (np.cumsum(own) - own) * HOP, own) + np.arange(n) * HOP
    frames = np.lib.stride_tricks.sliding_window_view(flat, FRAME)
    chroma = np.empty((n, 12))
    for k in range(0, n, CHUNK):
        spectrum = np.fft.rfft(frames[start[k : k + CHUNK]] * WINDOW, axis=1)
        chroma[k : k + CHUNK] = (spectrum.real**2 + spectrum.imag**2) @ FOLD
    chroma /= np.linalg.norm(chroma, axis=1, keepdims=True) + 1e-9
    image = np.zeros((n + 1, 13))
    image[1:, 1:] = chroma.cumsum(0).cumsum(1)
    places = n - SPAN + 1

    def area(t0: int, t1: int, p0: int, p1: int) -> np.ndarray:
        a, b = image[t0 : t0 + places], image[t1 : t1 + places]
        return b[:, p1] - b[:, p0] - a[:, p1] + a[:, p0]

    out = np.zeros(places, np.uint32)
    for kind, low, h, w in FILTERS:
        t, p = w // 2, low + h // 2
        whole = area(0, w, low, low + h)
        if kind == 0:
            part, scale = area(0, w, 0, 12) - whole, h / (12 - h)
        elif kind == 1:
            part, scale = area(0, t, low, low + h), 1.0
        elif kind == 2:
            part, scale = area(0, w, low, p), 1.0
        elif kind == 3:
            part, scale = area(0, t, low, p) + area(t, w, p, low + h), 1.0
        elif kind == 4:
            part, scale = area(w // 3, 2 * w // 3, low, low + h), 0.5
        else:
            part, scale = area(0, w, low + h // 3, low + 2 * h // 3), 0.5
        rest = whole if kind == 0 else whole - part
        value = np.log((1e-3 + np.maximum(rest, 0) * (1.0 if kind == 0 else scale)) / (1e-3 + np.maximum(part, 0) * (scale if kind == 0 else 1.0)))
        out = out << np.uint32(2) | GRAY[np.searchsorted(LEVELS, value)]
    ends = np.cumsum(own)
    found = iter([out[e - c : e - SPAN + 1] for e, c in zip(ends, own, strict=True)])
    return [next(found) if c else np.zeros(0, np.uint32) for c in counts]


def fingerprinted(table: DataFrame, media: Column, id_col: str, width: int = 1) -> DataFrame:
    """(doc_id, fp binary of little-endian 32-bit integers, n, digest of these, media digest)."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        raws = b.column("raw")
        out: list[bytes] = []
        for k in range(0, b.num_rows, 64):
            got = fingerprints([samples(x.as_py() or b"", width) for x in raws[k : k + 64]])
            out += [x.astype("<u4").tobytes() for x in got]
        digests = [hashlib.md5(x).hexdigest() if x else None for x in out]
        sounds = [hashlib.md5(x.as_py() or b"").hexdigest() for x in raws]
        return pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(out, pa.binary()), pa.array([len(x) // 4 for x in out], pa.int32()), pa.array(digests, pa.string()), pa.array(sounds, pa.string())], ["doc_id", "fp", "n", "digest", "media"])

    return map_arrow(table.select(F.col(id_col).cast("long").alias("doc_id"), media.cast("binary").alias("raw")), run, "doc_id long, fp binary, n int, digest string, media string")


def shared(firsts: DataFrame) -> DataFrame:
    """(key, doc_id, at, rep_id, rep_at): every place of an integer that several recordings have, with the recording of least id that
    has it and, for the k-th place in a recording, the k-th one there. Groups stream through sorted: a task holds a
    batch and the places in two recordings."""

    def spread(b: pa.RecordBatch) -> pa.RecordBatch:
        prints = [np.frombuffer(raw, "<u4") for raw in b.column("fp").to_pylist()]
        sizes = [len(x) for x in prints]
        docs = np.repeat(b.column("doc_id").to_numpy(), sizes)
        places = np.concatenate([np.arange(n, dtype=np.int32) for n in sizes])
        return pa.RecordBatch.from_arrays([pa.array(x) for x in (np.concatenate(prints).astype(np.int64), docs, places)], ["key", "doc_id", "at"])

    def paired(x: pa.Table, known: int, end: bool) -> tuple[pa.RecordBatch, pa.Table, int]:
        """Rows of the groups' complete recordings, of which `known` went before; what is left over for the next batch, and how
        much of that is known: the first recording's places in a group that goes on."""
        key, doc, at = (x.column(n).to_numpy() for n in ("key", "doc_id", "at"))
        i = np.arange(len(key))
        new = np.concatenate([[True], key[1:] != key[:-1]])
        fresh = new.copy()
        fresh[1:] |= doc[1:] != doc[:-1]
        group, run = (np.maximum.accumulate(np.where(n, i, 0)) for n in (new, fresh))
        several = np.zeros(len(key), bool)
        several[group[run != group]] = True
        other = group + i - run
        has = run[np.minimum(other, len(key) - 1)] == group
        last = len(key) if end else int(run[-1])
        out = (i < last) & (i >= known) & several[group]
        rep_at = pa.array(at[np.minimum(other, len(key) - 1)][out], mask=~has[out])
        rows = pa.RecordBatch.from_arrays([*(pa.array(c[out]) for c in (key, doc, at)), pa.array(doc[group][out]), rep_at], ["key", "doc_id", "at", "rep_id", "rep_at"])
        lead = np.flatnonzero(run == group[-1]) if not end and group[-1] < last else i[:0]
        return rows, pa.concat_tables([x.take(pa.array(lead)), x.slice(last)]), len(lead)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, known = None, 0
        for b in batches:
            if b.num_rows:
                x = pa.Table.from_batches([b])
                rows, held, known = paired(x if held is None else pa.concat_tables([held, x]).combine_chunks(), known, False)
                yield rows
        if held is not None and held.num_rows:
            yield paired(held.combine_chunks(), known, True)[0]

    each = map_arrow(firsts.select("doc_id", "fp"), spread, "key long, doc_id long, at int")
    return each.repartition("key").sortWithinPartitions("key", "doc_id", "at").mapInArrow(run, "key long, doc_id long, at int, rep_id long, rep_at int")


def votes(places: DataFrame) -> DataFrame:
    """(doc_id, rep_id, offset) with VOTES or more for a centre."""
    cast = places.filter("rep_at is not null and doc_id <> rep_id")
    return cast.groupBy("doc_id", "rep_id", (F.col("at") - F.col("rep_at")).alias("offset")).agg(F.count("*").alias("n")).filter(F.col("n") >= VOTES).drop("n")


def votes_between(places: DataFrame, classes: DataFrame) -> DataFrame:
    """(doc_id, rep_id, offset) with VOTES or more from all common integers, at all their places, of two recordings whose classes
    differ. Large groups are dealt in parts, each of which meets the whole group."""
    own = places.select("key", "doc_id", "at").join(classes, "doc_id", "left").select("key", "doc_id", "at", F.coalesce("class_id", "doc_id").alias("class_id")).repartition("key")
    mixed = own.groupBy("key").agg(F.min("class_id").alias("a"), F.max("class_id").alias("b"), F.count("*").alias("n")).filter("a < b").select("key", F.ceil(F.col("n") / PART).cast("int").alias("parts"))
    own = materialise(own.join(mixed.hint("merge"), "key"))
    left = own.withColumn("part", F.pmod(F.xxhash64("doc_id", "at"), "parts").cast("int"))
    right = own.select("key", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.col("doc_id").alias("rep_id"), F.col("at").alias("rep_at"), F.col("class_id").alias("rep_class"))
    met = left.join(right.hint("merge"), ["key", "part"]).filter((F.col("rep_id") < F.col("doc_id")) & (F.col("rep_class") != F.col("class_id")))
    counts = met.groupBy("doc_id", "rep_id", (F.col("at") - F.col("rep_at")).alias("offset")).agg(F.count("*").alias("n"))
    return counts.filter(F.col("n") >= VOTES).drop("n")


def bit_errors(a: np.ndarray, b: np.ndarray, offset: int) -> tuple[int, float]:
    """Overlap and share of differing bits with a's place i at b's place i - offset."""
    i0, i1 = max(0, offset), min(len(a), len(b) + offset)
    n = i1 - i0
    if n <= 0:
        return 0, 1.0
    return n, float(np.bitwise_count(a[i0:i1] ^ b[i0 - offset : i1 - offset]).sum()) / (32 * n)


def equal(a: np.ndarray, b: np.ndarray, offset: int) -> int:
    """Integers that are the same in both, a's place i at b's place i - offset."""
    i0, i1 = max(0, offset), max(offset, 0, min(len(a), len(b) + offset))
    return int(np.count_nonzero(a[i0:i1] == b[i0 - offset : i1 - offset]))


def verified(pairs: DataFrame, firsts: DataFrame) -> DataFrame:
    """The alignments with enough equal integers (n), a long enough overlap and few enough bit errors."""
    sides = pairs.join(firsts.select("doc_id", F.col("fp").alias("a")), "doc_id").join(firsts.select(F.col("doc_id").alias("rep_id"), F.col("fp").alias("b")), "rep_id")

    def verify(b: pa.RecordBatch) -> pa.RecordBatch:
        sides = [(np.frombuffer(x, "<u4"), np.frombuffer(y, "<u4"), o) for x, y, o in zip(*(b.column(n).to_pylist() for n in ("a", "b", "offset")), strict=True)]
        got = [(equal(*x), *bit_errors(*x)) for x in sides]
        columns = list(zip(*got, strict=True)) or [()] * 3
        arrays = [*(b.column(n) for n in ("doc_id", "rep_id", "offset")), *(pa.array(x, t) for x, t in zip(columns, (pa.int64(), pa.int32(), pa.float64()), strict=True))]
        return pa.RecordBatch.from_arrays(arrays, ["doc_id", "rep_id", "offset", "n", "overlap", "bit_error"])

    checked = map_arrow(sides.select("doc_id", "rep_id", "offset", "a", "b"), verify, "doc_id long, rep_id long, offset int, n long, overlap int, bit_error double")
    return checked.filter((F.col("n") >= VOTES) & (F.col("overlap") >= OVERLAP) & (F.col("bit_error") <= ERROR))


def classed(good: DataFrame) -> DataFrame:
    return contracted(good.select(F.col("rep_id").alias("a"), F.col("doc_id").alias("b"))).select(F.col("node").alias("doc_id"), F.col("root").alias("class_id"))


def align(table: DataFrame, media: Column, id_col: str = "doc_id", width: int = 1) -> DataFrame:
    """For each row its class (the least id of it) and its best alignment with an earlier recording, if it has one."""
    prints = materialise(fingerprinted(table, media, id_col, width))
    # Equal bytes are one recording, even where rounding gave them another bit in another batch.
    chosen = prints.filter("n > 0").groupBy("media").agg(F.min(F.struct("doc_id", "digest")).alias("c")).select("media", F.col("c.digest").alias("digest"))
    firsts = materialise(prints.filter("n > 0").groupBy("digest").agg(F.min("doc_id").alias("doc_id"), F.first("fp").alias("fp")))
    places = materialise(shared(firsts))
    linked = materialise(verified(votes(places), firsts))
    rest = materialise(verified(votes_between(places, classed(linked)), firsts))
    good = linked.unionByName(rest)
    classes = classed(good).withColumnRenamed("doc_id", "first_id")
    best = good.groupBy("doc_id").agg(F.min_by(F.struct("rep_id", "offset", F.col("n").alias("votes"), "overlap", "bit_error"), F.struct("bit_error", F.col("rep_id"))).alias("m")).select(F.col("doc_id").alias("first_id"), "m.*")
    by_first = firsts.select("digest", F.col("doc_id").alias("first_id")).join(classes, "first_id", "left").join(best, "first_id", "left")
    full = prints.select("doc_id", "n", "media").join(chosen, "media", "left").join(by_first, "digest", "left")
    copy = F.col("doc_id") != F.col("first_id")
    return full.select(
        "doc_id",
        F.col("n").cast("long").alias("n_integers"),
        F.coalesce("class_id", "first_id", "doc_id").alias("class_id"),
        F.when(copy, F.col("first_id")).otherwise(F.col("rep_id")).alias("aligned_with"),
        F.when(copy, 0).otherwise(F.col("offset")).cast("long").alias("offset_frames"),
        F.when(copy, F.col("n")).otherwise(F.col("votes")).cast("long").alias("votes"),
        F.when(copy, F.col("n")).otherwise(F.col("overlap")).cast("long").alias("overlap"),
        F.when(copy, 0.0).otherwise(F.col("bit_error")).alias("bit_error"),
    )
