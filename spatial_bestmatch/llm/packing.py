"""Concatenate and cut: token sequences of a fixed length without padding between documents.

Pass one tokenises each document once and writes its ids with its place within its partition; the partitions' token
totals, one number each, give every partition a global offset by a prefix sum. Pass two cuts each document at the
multiples of the sequence length, with no shuffle: a document that crosses a boundary becomes several pieces. Only the
last sequence is short, and is padded by whoever lays out the rows (`sequences`).

A null or empty text is one end token. Repeated rows are packed each. An empty table gives no piece. Extra columns are
not read. Documents follow the order of the table's partitions as first written; that order is kept in the written table,
so a retry cannot change it.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BATCH_BYTES, BATCH_ROWS, id_text, map_arrow, materialise, worker_cache

#: Most word forms that a worker remembers; later ones are coded each time. Texts that are coded together.
MEMO_LIMIT, CODED_ROWS = 700_000, 1024
#: Stands between words that are coded in one call; words that hold it are coded apart.
APART = "\x01"
MARKS = ",.;:!?*$%&#|)]}"
#: Above so many partitions the offsets are joined, not broadcast.
BROADCAST_PARTITIONS = 200_000


class WordCoder:
    """Ids of whole texts by the tokenizer file, with a memory for words. The tokenizer never joins what a space or line
    feed separates, so words between these are coded apart. A word's ids are those of its lower-case form, and marks
    after its last letter are coded on their own."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        # For plain words, which no normaliser changes and no pattern splits: the same model on its own.
        self.bare = Tokenizer(self.tokenizer.model)
        self.bare.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        self.width = np.dtype(self.stored_width(path))
        sep = self.tokenizer.encode(APART, add_special_tokens=False).ids
        self.sep = sep[0] if len(sep) == 1 else None
        self.tails: dict[str, bytes] = {}
        self.stems: dict[str, bytes] = {}

    @staticmethod
    def stored_width(path: str) -> str:
        """Bytes that an id takes in the stored table."""
        from tokenizers import Tokenizer

        return "<u2" if Tokenizer.from_file(path).get_vocab_size() <= 1 << 16 else "<u4"

    def each(self, words: list[str]) -> list[bytes]:
        return [np.array(e.ids, self.width).tobytes() for e in self.tokenizer.encode_batch_fast(words, add_special_tokens=False)]

    def raw(self, stems: set[str]) -> dict[str, bytes]:
        """Ids of each stem; plain ones (letters of Latin-1, in lower case) by the bare model."""
        plain, odd = [], []
        for w in stems:
            (plain if w.isalpha() and (w.isascii() or max(w) <= "\xff") else odd).append(w)
        out = dict(zip(plain, self.together(self.bare, plain), strict=True))
        out.update(zip(odd, self.together(self.tokenizer, odd), strict=True))
        return out

    def together(self, tokenizer, words: list[str]) -> list[bytes]:
        """All coded in one call, where the separator allows."""
        if not words or self.sep is None or any(APART in w or "<|" in w for w in words):
            return self.each(words)
        ids = np.array(tokenizer.encode_batch_fast([f" {APART} ".join(words)], add_special_tokens=False)[0].ids, self.width)
        ends = [*(np.flatnonzero(ids == self.sep) * ids.itemsize).tolist(), ids.nbytes]
        if len(ends) != len(words):
            return self.each(words)
        whole, out, at = ids.tobytes(), [], 0
        for e in ends:
            out.append(whole[at:e])
            at = e + ids.itemsize
        return out

    def marks(self, tail: str) -> bytes:
        if tail not in self.tails:
            if len(self.tails) > MEMO_LIMIT // 100:
                self.tails.clear()
            self.tails[tail] = self.each([tail])[0]
        return self.tails[tail]

    def words(self, words: pa.Array) -> list[bytes]:
        """Ids of distinct words, by form and marks at the end. Within Latin-1, lower case and normal form are those of every
        library, and marks behind a letter are always tokens of their own (an apostrophe might start a contraction)."""
        bare = pc.utf8_rtrim(words, characters=MARKS)
        latin = pc.and_not(pc.match_substring_regex(words, "^[\\x{00}-\\x{FF}]*$"), pc.match_substring(words, "<|"))
        cut = pc.and_(latin, pc.match_substring_regex(bare, "\\pL$"))
        form = pc.if_else(latin, pc.utf8_lower(pc.if_else(cut, bare, words)), words).dictionary_encode()
        stems, memo = form.dictionary.to_pylist(), self.stems
        ids = list(map(memo.get, stems))
        unknown = [k for k, x in enumerate(ids) if x is None]
        new = self.raw({stems[k] for k in unknown} - {""}) | {"": b""}
        for k in unknown:
            ids[k] = new[stems[k]]
        if len(memo) < MEMO_LIMIT:
            memo.update(new)
        out = [ids[k] for k in form.indices.to_pylist()]
        extra = pc.subtract(pc.binary_length(words), pc.binary_length(bare)).to_numpy(zero_copy_only=False)
        marked = np.flatnonzero(cut.to_numpy(zero_copy_only=False) & (extra > 0))
        for k, w, n in zip(marked.tolist(), words.take(pa.array(marked)).to_pylist(), extra[marked].tolist(), strict=True):
            out[k] += self.marks(w[-n:])
        return out

    def code(self, texts: pa.Array, end: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts laid end to end, tokens of each text); with `end` each text is closed by it. Words are told apart
        and numbered by Arrow, coded once each, and laid out by NumPy."""
        split = pc.split_pattern(pc.replace_substring(texts, "\n", " "), " ")
        coded = split.flatten().dictionary_encode()
        each = self.words(coded.dictionary)
        table = np.frombuffer(b"".join(each), self.width)
        size = np.array([len(x) for x in each], np.int64) // self.width.itemsize
        at, place = np.cumsum(size) - size, coded.indices.to_numpy()
        n = size[place]
        ends = np.concatenate([[0], np.cumsum(n)])
        out = table[np.repeat(at[place] - ends[:-1], n) + np.arange(ends[-1])]
        bounds = ends[np.concatenate([[0], np.cumsum(pc.list_value_length(split).to_numpy())])]
        counts = np.diff(bounds)
        if end is not None:
            out, counts = np.insert(out, bounds[1:], end), counts + 1
        return out, counts


def coder(path: str) -> WordCoder:
    return worker_cache(("words", path), lambda: WordCoder(path))


STORED = "doc_id long, part int, start long, n_tokens long, ids binary"


def tokenised(docs: DataFrame, path: str, end_id: int) -> DataFrame:
    """Pass one. `start` counts from the partition's first token; `ids` are little-endian, as wide as the vocabulary asks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, at, own = TaskContext.get().partitionId(), 0, coder(path)
        for b in batches:
            for k in range(0, b.num_rows, CODED_ROWS):
                rows = b.slice(k, CODED_ROWS)
                ids, counts = own.code(rows.column("text"), end_id)
                stops = np.concatenate([[0], np.cumsum(counts)])
                raw = pa.Array.from_buffers(pa.binary(), len(counts), [None, pa.py_buffer((stops * ids.itemsize).astype(np.int32)), pa.py_buffer(ids)])
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(np.full(len(counts), part, np.int32)), pa.array(at + stops[:-1]), pa.array(counts), raw], [x.split()[0] for x in STORED.split(", ")])
                at += int(stops[-1])

    docs.sparkSession.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    docs.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    return docs.mapInArrow(run, STORED)


PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def pack(docs: DataFrame, path: str, length: int = 4096, end_id: int = 2, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece; with_ids adds the piece's ids."""
    spark = docs.sparkSession
    stored = materialise(tokenised(id_text(docs, id_col, text_col), path, end_id), compression="zstd")
    totals = sorted((r["part"], r["n"]) for r in stored.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect())  # a row per partition
    bases = list(accumulate((n for _, n in totals), initial=0))
    offsets = spark.createDataFrame([(p, b) for (p, _), b in zip(totals, bases, strict=False)], "part int, base long")
    if len(totals) <= BROADCAST_PARTITIONS:
        offsets = F.broadcast(offsets)
    width = np.dtype(WordCoder.stored_width(path))
    placed = stored.join(offsets, "part").select("doc_id", (F.col("base") + F.col("start")).alias("at"), "n_tokens", "ids")

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        rows: list[list] = [[] for _ in range(7)]
        own = []
        for doc, at, n, raw in zip(*(b.column(c).to_pylist() for c in ("doc_id", "at", "n_tokens", "ids")), strict=True):
            ids = np.frombuffer(raw, width).astype("<u4")
            s = 0
            while s < n:
                size = min(n - s, length - (at + s) % length)
                piece = ids[s : s + size]
                for c, v in zip(rows, (doc, s, size, zlib.crc32(piece.tobytes()), n, (at + s) // length, (at + s) % length), strict=True):
                    c.append(v)
                if with_ids:
                    own.append(piece.astype(np.int32))
                s += size
        arrays = [pa.array(c, pa.int64()) for c in rows]
        names = [x.split()[0] for x in PIECES.split(", ")]
        if with_ids:
            ends = np.concatenate([[0], np.cumsum([len(x) for x in own])]).astype(np.int32)
            arrays.append(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(own) if own else np.zeros(0, np.int32))))
            names.append("ids")
        return pa.RecordBatch.from_arrays(arrays, names)

    return map_arrow(placed, run, PIECES + (", ids array<int>" if with_ids else ""))


def sequences(pieces: DataFrame, length: int = 4096, pad_id: int = 0) -> DataFrame:
    """(sequence_id, ids, n_tokens): the rows themselves, from pieces with ids; the last is padded to `length`."""
    whole = F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("offset", "ids"))), lambda x: x["ids"]))
    out = pieces.groupBy("sequence_id").agg(whole.alias("ids"), F.sum("length").alias("n_tokens"))
    return out.withColumn("ids", F.concat("ids", F.array_repeat(F.lit(pad_id), F.greatest(F.lit(0), F.lit(length) - F.size("ids")))))
