"""A per-process table of what a tokenizer makes of each piece of text."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


class Runs:
    """Runs of ids by piece: a column of pieces and flat arrays of their ids.

    A batch asks for each of its distinct pieces once; what is not known is
    computed.  When the table would hold over ``limit`` pieces it starts anew,
    so memory is bounded by that and the pieces of one batch.
    """

    def __init__(self, of: Callable[[str], Sequence[int]], limit: int):
        self.of, self.limit = of, limit
        self._clear()

    def _clear(self) -> None:
        self.known = pa.array([], pa.string())
        self.start, self.ids = np.zeros(1, np.int64), np.zeros(0, np.uint32)  # piece k has ids[start[k]:start[k + 1]]

    def rows(self, pieces: pa.Array) -> np.ndarray:
        """Where each of a batch's distinct pieces stands in the table."""
        row = pc.index_in(pieces, value_set=self.known)
        if len(self.known) + row.null_count > self.limit:
            self._clear()
            row = pa.nulls(len(pieces), pa.int32())
        if not row.null_count:
            return row.to_numpy()
        missing = row.is_null()
        new = pieces.filter(missing)
        runs = [*map(self.of, new.to_pylist())]
        stop = np.cumsum([len(run) for run in runs])
        out = row.fill_null(0).to_numpy().copy()
        out[missing.to_numpy(zero_copy_only=False)] = len(self.known) + np.arange(len(new))
        self.known = pa.concat_arrays([self.known, new])
        self.start = np.concatenate((self.start, self.start[-1] + stop))
        self.ids = np.concatenate((self.ids, np.fromiter(chain.from_iterable(runs), np.uint32, int(stop[-1]))))
        return out

    def spelled(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of a row of pieces (uint32), and the number of ids of each piece."""
        if not len(pieces):
            return np.zeros(0, np.uint32), np.zeros(0, np.int64)
        coded = pieces.dictionary_encode()
        row = self.rows(coded.dictionary)[coded.indices.to_numpy()]
        first = self.start[row]
        size = self.start[row + 1] - first
        stop = np.cumsum(size)
        at = np.repeat(first - (stop - size), size) + np.arange(int(stop[-1]))
        return self.ids[at], size
