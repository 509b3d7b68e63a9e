"""Cells of a model's tables as arrays: one copy for all synopses of a graph, large ones in files that are mapped and not held."""

from __future__ import annotations

import tempfile
import threading
from collections.abc import Callable, Iterator, Mapping

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

#: Bytes from which on an array lies in a file.
LARGE = 1 << 22
#: Numbers of both values, four sums, the synopses that have the cell.
KINDS = (np.int32, np.int32, *[np.float64] * 4, np.int64)


def room(n: int, kind: type) -> np.ndarray:
    """Space for ``n`` numbers; much of it in a file without a name, which goes with the array."""
    if n * np.dtype(kind).itemsize < LARGE:
        return np.empty(n, kind)
    with tempfile.TemporaryFile() as file:  # the map keeps it
        return np.memmap(file, kind, "w+", shape=(n,))


def aside(x: np.ndarray) -> np.ndarray:
    """The same numbers, in a file if they are many."""
    if x.nbytes < LARGE:
        return x
    out = room(len(x), x.dtype.type)
    out[:] = x
    return out


def packer(left: list[str], right: list[str]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Batches of cells ``x1, x2``, sums and ``g`` as one row each, with values by their place in the lists."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = [pa.array(names, pa.string()) for names in (left, right)]
        for b in batches:
            columns = [pc.index_in(b.column(k), value_set=own) for k, own in enumerate(known)] + [b.column(k) for k in range(2, len(KINDS))]
            blobs = [c.to_numpy(zero_copy_only=False).astype(kind).tobytes() for c, kind in zip(columns, KINDS, strict=True)]
            yield pa.record_batch([pa.array([x], pa.binary()) for x in blobs], [f"b{k}" for k in range(len(KINDS))])

    return pack


class Shared:
    """The cells of one table that any of the synopses has. Those of ``rows`` are fetched, a partition at a time, when they are first read."""

    def __init__(self, left: list[str], right: list[str], size: int, columns: list[np.ndarray] | None = None, rows: DataFrame | None = None):
        self.names, self.size, self._columns, self._rows, self._lock = (left, right), size, columns, rows, threading.Lock()

    def columns(self) -> list[np.ndarray]:
        with self._lock:
            if self._columns is None:
                out, at = [room(self.size, kind) for kind in KINDS], 0
                packed = self._rows.mapInArrow(packer(*self.names), ", ".join(f"b{k} binary" for k in range(len(KINDS))))
                for row in packed.toLocalIterator():
                    parts = [np.frombuffer(x, kind) for x, kind in zip(row, KINDS, strict=True)]
                    for column, part in zip(out, parts, strict=True):
                        column[at : at + len(part)] = part
                    at += len(parts[0])
                if at != self.size:
                    raise ValueError(f"{at} cells of {self.size}")
                self._columns = out
            return self._columns

    def __getstate__(self) -> tuple:
        return *self.names, self.size, [np.array(x) for x in self.columns()]

    def __setstate__(self, state: tuple) -> None:
        self.__init__(*state)


class Cells(Mapping):
    """The cells of a table that one synopsis has: pairs of values to their four sums."""

    def __init__(self, shared: Shared, bit: int, size: int, names: tuple[dict[str, str], dict[str, str]]):
        #: ``names`` are the synopsis's own for values that it spells otherwise.
        self.shared, self.bit, self.size, self._own = shared, bit, size, names

    def names(self, side: int) -> list[str]:
        from graphsel.model.statistics import unmarked

        return [self._own[side].get(x) or unmarked(x) for x in self.shared.names[side]]

    def numbers(self) -> tuple[np.ndarray, list[np.ndarray]]:
        """Which of the shared cells are there, and the columns of all."""
        columns = self.shared.columns()
        return np.flatnonzero(columns[-1] & (1 << self.bit)), columns

    def columns(self, left: dict[str, int] | None, right: dict[str, int] | None) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
        """Numbers of the values on both sides by the given numbering (None: all are 0), and the four sums."""
        at, columns = self.numbers()
        ends = []
        for side, states in enumerate((left, right)):
            number = np.array([0 if states is None else states.get(x, -1) for x in self.names(side)], np.int32)
            ends.append(aside(number[columns[side][at]]))
        return *ends, [aside(c[at]) for c in columns[2:6]]

    def __len__(self) -> int:
        return self.size

    def __iter__(self) -> Iterator[tuple[str, str]]:
        return (key for key, _ in self.items())

    def items(self) -> list:
        at, columns = self.numbers()
        left, right = (np.array(self.names(k), object)[columns[k][at]].tolist() for k in (0, 1))
        return list(zip(zip(left, right, strict=True), zip(*[c[at].tolist() for c in columns[2:6]], strict=True), strict=True))

    def values(self) -> list:
        return [v for _, v in self.items()]

    def __getitem__(self, key: tuple[str, str]) -> tuple[float, float, float, float]:
        at, columns = self.numbers()
        for side, x in enumerate(key):
            at = at[np.isin(columns[side][at], [k for k, name in enumerate(self.names(side)) if name == x])]
        if not len(at):
            raise KeyError(key)
        return tuple(float(c[at[0]]) for c in columns[2:6])


def split(table: pa.Table, heads: int) -> dict[tuple[str, ...], Shared]:
    """Rows of some columns that name a table, both values, sums and ``g``, by table."""
    columns = [table.column(k).combine_chunks().dictionary_encode() for k in range(heads + 2)]
    codes = [np.asarray(c.indices, np.int64) for c in columns]
    words = [c.dictionary.to_pylist() for c in columns]
    numbers = [np.asarray(table.column(k).to_numpy()) for k in range(heads + 2, table.num_columns)]
    of = np.zeros(table.num_rows, np.int64)
    for k in range(heads):
        of = of * len(words[k]) + codes[k]
    out = {}
    order = np.argsort(of, kind="stable")
    _, starts = np.unique(of[order], return_index=True)
    for at in np.split(order, starts[1:]) if len(order) else []:
        key = tuple(words[k][codes[k][at[0]]] for k in range(heads))
        sides = [np.unique(codes[heads + k][at], return_inverse=True) for k in (0, 1)]
        names = [[words[heads + k][x] for x in sides[k][0]] for k in (0, 1)]
        parts = [sides[0][1], sides[1][1], *(c[at] for c in numbers)]
        out[key] = Shared(*names, len(at), [aside(p.astype(kind)) for p, kind in zip(parts, KINDS, strict=True)])
    return out
