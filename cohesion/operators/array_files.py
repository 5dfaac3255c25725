"""Arrays in files that driver and tasks map, written part by part; nobody holds a whole one."""

from __future__ import annotations

import os
import tempfile
from collections.abc import Callable, Iterator
from urllib.parse import urlparse

import numpy as np
import pyarrow as pa
from pyspark import SparkFiles
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cohesion.session import discard, fresh_path, materialise

#: Rows that a task packs at once, and rows of a part.
PACK_ROWS = 500_000
PART_ROWS = 1_000_000
#: Sets of arrays that a process keeps open.
OPEN = 4
_OPENED: dict[str, object] = {}


class ArrayFiles:
    """Named arrays in one folder: the shared folder, or where that is no local one, files that Spark sends to its executors."""

    def __init__(self, spark: SparkSession, label: str):
        place = urlparse(fresh_path(spark, label))
        self.shared = place.scheme in ("", "file")
        self.folder = place.path if self.shared else tempfile.mkdtemp(prefix=f"{label}-")
        self.name = os.path.basename(place.path)
        self.types: dict[str, np.dtype] = {}
        os.makedirs(self.folder, exist_ok=True)

    def _path(self, name: str) -> str:
        return f"{self.folder}/{self.name}-{name}"

    def add(self, spark: SparkSession, **arrays: np.ndarray) -> None:
        for name, array in arrays.items():
            array.tofile(self._path(name))
            self._added(spark, name, array.dtype)

    def _added(self, spark: SparkSession, name: str, dtype: np.dtype) -> None:
        self.types[name] = np.dtype(dtype)
        if not self.shared:
            spark.sparkContext.addFile(self._path(name))

    def add_parts(self, parts: DataFrame, **types: type) -> None:
        """Arrays from a table (part, one binary column an array), in the order of the parts."""
        spark, parts = parts.sparkSession, materialise(parts, "array-parts")
        rows = sorted(parts.select("part", *[F.length(name).alias(name) for name in types]).collect())
        ends = np.cumsum([list(r)[1:] for r in rows], axis=0, dtype=np.int64).reshape(-1, len(types))
        begin = {r["part"]: end - list(r)[1:] for r, end in zip(rows, ends)}
        files = [open(self._path(name), "wb") for name in types]
        for row in parts.toLocalIterator():
            for file, at, data in zip(files, begin[row["part"]].tolist(), row[1:]):
                file.seek(at)
                file.write(data)
        for file, (name, dtype) in zip(files, types.items()):
            file.close()
            self._added(spark, name, dtype)
        discard(parts)

    def open(self, name: str) -> np.ndarray:
        path = self._path(name)
        if not self.shared and not os.path.exists(path):
            path = SparkFiles.get(os.path.basename(path))
        return np.asarray(np.memmap(path, self.types[name], "r")) if os.path.getsize(path) else np.zeros(0, self.types[name])


class Shared:
    """What ``make`` builds from the arrays of a folder: like a broadcast, but mapped."""

    def __init__(self, files: ArrayFiles, make: Callable[[dict[str, np.ndarray]], object]):
        self.files, self.make = files, make

    @property
    def value(self):
        if self.files.name not in _OPENED:
            while len(_OPENED) >= OPEN:
                _OPENED.pop(next(iter(_OPENED)))
            _OPENED[self.files.name] = self.make({name: self.files.open(name) for name in self.files.types})
        return _OPENED[self.files.name]


def gathered(rows: DataFrame, parts: int, width: int, code: Callable[..., tuple[np.ndarray, list[np.ndarray]]], finish: Callable[..., list[np.ndarray]], names: list[str]) -> DataFrame:
    """A table for ``add_parts``: ``code`` gives part and ``width`` 32-bit columns of rows, ``finish`` the arrays of a part from its number and columns.

    Rows travel packed by part, so that the exchange moves few and large ones.
    """

    def packed(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, columns = code(*(c.to_numpy() for c in pa.Table.from_batches(held).columns))
        order = np.argsort(part, kind="stable")
        found, at = np.unique(part[order], return_index=True)
        columns = np.stack([c.astype(np.int32) for c in columns])[:, order]
        data = [columns[:, a:b].tobytes() for a, b in zip(at.tolist(), [*at.tolist()[1:], len(part)])]
        yield pa.RecordBatch.from_arrays([pa.array(found.astype(np.int32)), pa.array(data, pa.binary())], ["part", "data"])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += len(batch)
            if n >= PACK_ROWS:
                yield from packed(held)
                held, n = [], 0
        if n:
            yield from packed(held)

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[np.ndarray]] = {}
        for batch in batches:
            for part, data in zip(batch.column(0).to_pylist(), batch.column(1)):
                held.setdefault(part, []).append(np.frombuffer(data.as_buffer(), np.int32))
        for part in sorted(held):
            done = finish(part, *np.concatenate([x.reshape(width, -1) for x in held.pop(part)], axis=1))
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), *(pa.array([x.tobytes()], pa.binary()) for x in done)], ["part", *names])

    moved = rows.mapInArrow(pack, "part int, data binary").repartitionById(parts, "part")
    return moved.mapInArrow(unpack, "part int, " + ", ".join(f"{name} binary" for name in names))
