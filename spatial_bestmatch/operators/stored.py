"""Datasets of task mode as files in the shared folder, for sets too large to be sent out in memory.

Each dataset becomes one array of ids in order, one of sides, and a grid of cells in compressed rows, written by one task as
its sorted rows stream past and mapped into memory by whoever searches: a probe reads the pages of its cells and no more. Where the
shared folder is not a path of the machines, files are copied there and, once a process, back.
"""

from __future__ import annotations

import json
import os
import re
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.predicates import SIDES
from ..session import scratch_path
from .task import GridIndex, grid_cell

#: Rectangles that are handled at once while a grid is made.
CHUNK = 1 << 18


def on_disk(path: str) -> str | None:
    """The path that the operating system knows, or None for other file systems."""
    plain = re.sub(r"^file:(//)?(?=/)", "", path)
    return plain if plain.startswith("/") else None


def mapped(folder: str, name: str, kind: str, n: int, columns: int = 0) -> np.ndarray:
    shape = (n, columns) if columns else (n,)
    return np.memmap(f"{folder}/{name}", kind, "r", shape=shape).view(np.ndarray)


def write_grid(folder: str, n: int) -> dict:
    """Lists a dataset's rectangles by cell, with two passes over them in chunks."""
    rects = mapped(folder, "sides", "<f8", n, 4)
    low, high, wide = np.full(2, np.inf), np.full(2, -np.inf), 0.0
    for a in range(0, n, CHUNK):
        r = rects[a : a + CHUNK]
        low, high, wide = np.minimum(low, r[:, :2].min(0)), np.maximum(high, r[:, 2:].max(0)), wide + float((r[:, 2:] - r[:, :2]).mean(1).sum())
    grid = GridIndex.empty(rects, grid_cell(wide / n, n), low, high)
    count = np.zeros(grid.side**2 + 1, np.int64)
    for a in range(0, n, CHUNK):
        count[1:] += np.bincount(grid._cells(rects[a : a + CHUNK])[1], minlength=grid.side**2)
    first = np.cumsum(count)
    kind = "<i4" if n < 1 << 31 else "<i8"
    members = np.memmap(f"{folder}/members", kind, "w+", shape=(int(first[-1]),))
    free = first[:-1].copy()
    for a in range(0, n, CHUNK):
        owner, cells = grid._cells(rects[a : a + CHUNK])
        order = np.argsort(cells, kind="stable")
        cells = cells[order]
        start = np.flatnonzero(np.concatenate([[True], cells[1:] != cells[:-1]]))
        long = np.diff(np.append(start, len(cells)))
        members[free[cells] + np.arange(len(cells)) - np.repeat(start, long)] = owner[order] + a
        free[cells[start]] += long
    members.flush()
    first.astype("<i8").tofile(f"{folder}/first")
    return {"cell": grid.cell, "x0": float(low[0]), "y0": float(low[1]), "side": grid.side, "listed": int(first[-1]), "kind": kind}


def fetched(path: str) -> str:
    """The folder of a dataset as a path of this machine."""
    folder = on_disk(path)
    if folder is None:
        from pyarrow import fs

        folder = tempfile.mkdtemp(prefix="sets_")
        fs.copy_files(path, f"file://{folder}")
    return folder


def kept(base: str, folder: str, n: int) -> dict:
    """What is to be known of a dataset whose ids and sides lie in a folder of this machine, with its grid made and all of it in the
    shared folder `base`."""
    told = {"n": n, "folder": folder, **write_grid(folder, n)}
    if on_disk(base) is None:
        from pyarrow import fs

        told["folder"] = f"{base}/{os.path.basename(folder)}"
        fs.copy_files(f"file://{folder}", told["folder"])
    return told


class Stored:
    """What `send` gives for large sets; like a broadcast it has a value, here of mapped arrays, and can be given up by the driver."""

    def __init__(self, path: str, sets: dict[int, dict], spark: SparkSession):
        self._path, self._sets, self._spark, self._value = path, sets, spark, None

    def __getstate__(self) -> dict:
        return {"_path": self._path, "_sets": self._sets, "_spark": None, "_value": None}

    @property
    def value(self) -> dict[int, tuple[np.ndarray, np.ndarray, GridIndex]]:
        if self._value is None:
            self._value = {d: self._opened(m) for d, m in self._sets.items()}
        return self._value

    def _opened(self, m: dict) -> tuple[np.ndarray, np.ndarray, GridIndex]:
        folder = fetched(m["folder"])
        ids, rects = mapped(folder, "ids", "<i8", m["n"]), mapped(folder, "sides", "<f8", m["n"], 4)
        first, members = mapped(folder, "first", "<i8", m["side"] ** 2 + 1), mapped(folder, "members", m["kind"], m["listed"])
        return ids, rects, GridIndex.listed_by(rects, m["cell"], m["x0"], m["y0"], m["side"], first, members)

    def unpersist(self) -> None:
        """Deletes the files; nothing may search these sets any more. The session is the one that wrote them: a thread need not have
        an active one."""
        self._value = None
        where = self._spark._jvm.org.apache.hadoop.fs.Path(self._path)
        where.getFileSystem(self._spark._jsparkSession.sessionState().newHadoopConf()).delete(where, True)


def store(rects: DataFrame) -> Stored:
    """The datasets of `rects`, each written by one task from its rows in order of ids."""
    base = scratch_path(rects.sparkSession, "sets")
    here = on_disk(base)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, folder, n, ids, sides = None, "", 0, None, None

        def close() -> pa.RecordBatch:
            ids.close()
            sides.close()
            return pa.RecordBatch.from_arrays([pa.array([now], pa.int32()), pa.array([json.dumps(kept(base, folder, n))])], ["dataset", "told"])

        for b in batches:
            dataset = b.column("dataset").to_numpy()
            for part in np.split(np.arange(len(dataset)), np.flatnonzero(np.diff(dataset)) + 1):
                if not len(part):
                    continue
                if now is None or dataset[part[0]] != now:
                    if now is not None:
                        yield close()
                    now, n = int(dataset[part[0]]), 0
                    folder = f"{here or tempfile.mkdtemp(prefix='sets_')}/{uuid.uuid4().hex}"  # its own for each attempt
                    os.makedirs(folder)
                    ids, sides = open(f"{folder}/ids", "wb"), open(f"{folder}/sides", "wb")
                own = b.slice(int(part[0]), len(part))
                own.column("obj_id").to_numpy().astype("<i8").tofile(ids)
                np.column_stack([own.column(s).to_numpy() for s in SIDES]).astype("<f8").tofile(sides)
                n += len(part)
        if now is not None:
            yield close()

    rows = rects.select("dataset", F.col("obj_id").cast("long").alias("obj_id"), *SIDES)
    told = rows.repartition("dataset").sortWithinPartitions("dataset", "obj_id").mapInArrow(run, "dataset int, told string").collect()
    return Stored(base, {r["dataset"]: json.loads(r["told"]) for r in told}, rects.sparkSession)


def widened(sets: Stored, half: float) -> Stored:
    """The same objects with each side moved outwards by `half`, a dataset to a task."""
    base, old = scratch_path(sets._spark, "sets"), sets._sets
    here, names = on_disk(base), sorted(old)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in b.column("id").to_pylist():
                m = old[names[k]]
                before, folder = fetched(m["folder"]), f"{here or tempfile.mkdtemp(prefix='sets_')}/{uuid.uuid4().hex}"
                os.makedirs(folder)
                try:
                    os.link(f"{before}/ids", f"{folder}/ids")
                except OSError:
                    shutil.copyfile(f"{before}/ids", f"{folder}/ids")
                rects = mapped(before, "sides", "<f8", m["n"], 4)
                with open(f"{folder}/sides", "wb") as sides:
                    for a in range(0, m["n"], CHUNK):
                        r = rects[a : a + CHUNK]
                        np.concatenate([r[:, :2] - half, r[:, 2:] + half], axis=1).astype("<f8", copy=False).tofile(sides)
                yield pa.RecordBatch.from_arrays([pa.array([names[k]], pa.int32()), pa.array([json.dumps(kept(base, folder, m["n"]))])], ["dataset", "told"])

    told = sets._spark.range(0, len(names), 1, len(names)).mapInArrow(run, "dataset int, told string").collect()
    return Stored(base, {r["dataset"]: json.loads(r["told"]) for r in told}, sets._spark)
