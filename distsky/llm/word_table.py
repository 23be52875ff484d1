"""A bounded, worker-local table of values that depend on a word alone.

Text statistics that decompose over words are computed once for each different word of a worker's
recent past; the table is emptied when full, so it bounds memory and never changes a result."""

from __future__ import annotations

from collections.abc import Callable
from itertools import repeat

import numpy as np

from distsky.llm.shared import CACHE_WORDS


class WordTable:
    """``compute(words) -> array`` gives a row for each new word; ask for many words at once."""

    def __init__(self, compute: Callable[[list[bytes]], np.ndarray], limit: int = CACHE_WORDS):
        self.compute, self.limit = compute, limit
        self.at: dict[bytes, int] = {}
        self.rows: np.ndarray | None = None

    def _store(self, new: list[bytes]) -> None:
        values, base = self.compute(new), len(self.at)
        need = base + len(new)
        if self.rows is None or need > len(self.rows):
            grown = np.empty((max(2 * need, 1024), *values.shape[1:]), values.dtype)
            if self.rows is not None:
                grown[:base] = self.rows[:base]
            self.rows = grown
        self.rows[base:need] = values
        self.at.update(zip(new, range(base, need), strict=True))

    def lookup(self, words: list[bytes]) -> np.ndarray:
        """The value of each word."""
        index = np.fromiter(map(self.at.get, words, repeat(-1)), np.int64, len(words))
        missing = np.flatnonzero(index < 0)
        if len(missing):
            new = list(dict.fromkeys([words[i] for i in missing.tolist()]))
            if self.at and len(self.at) + len(new) > self.limit:
                self.at, self.rows = {}, None
                new = list(dict.fromkeys(words))
            self._store(new)
            index = np.fromiter(map(self.at.__getitem__, words), np.int64, len(words))
        elif self.rows is None:
            return self.compute([])
        return self.rows[index]
