"""Greedy word-piece lengths by a linear longest-match automaton.

The vocabulary is a trie.  Each node has a failure link and the number of pieces that are popped when
it is followed, both computed once, so that reading a word touches every byte once and every failure
link pays for a byte already read: the number of pieces of the greedy longest-match segmentation
comes out in linear time and no piece is ever built.

The vocabulary is one of the public byte-level ones (rank file: base64 piece and rank on a line).  A word
that does not start its text's first byte is preceded by a blank there; here every word carries its
blank, so pieces that start with a blank are the word-initial ones and all others continue.  All
256 single bytes are pieces, so every word can be segmented.  A worker counts each different word once.

Results: n_words, n_tokens (pieces over all words), max_word_tokens (pieces of the longest word).
Edge cases: null, empty and blank texts have 0 words, 0 tokens; rows stay rows; an empty table gives an
empty result; long words are linear as well.
"""

from __future__ import annotations

import base64
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from distsky.llm.shared import as_bytes, held, in_portions
from distsky.llm.word_table import WordTable
from distsky.sources.ship import ship


def vocabulary_path() -> str:
    from distsky import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def load_pieces(path: str) -> list[bytes]:
    with open(path, "rb") as lines:
        return [base64.b64decode(line.split()[0]) for line in lines if line.strip()]


class LongestMatch:
    """Trie with failure links; ``count(word)`` is the number of greedy longest-match pieces."""

    def __init__(self, pieces: list[bytes]):
        children: list[dict[int, int]] = [{}]
        is_piece = [False]
        for piece in pieces:
            node = 0
            for b in piece:
                step = children[node].get(b)
                if step is None:
                    step = children[node][b] = len(children)
                    children.append({})
                    is_piece.append(False)
                node = step
            if node:
                is_piece[node] = True
        lacking = [b for b in range(256) if b not in children[0] or not is_piece[children[0][b]]]
        if lacking:
            raise ValueError(f"{len(lacking)} single bytes are not pieces")
        fail, pops = [0] * len(children), [0] * len(children)
        # Breadth first, so that a node's link leads to a finished one.  At a piece the whole path is popped;
        # elsewhere the parent's pops come first and then those on the way to a node that knows the byte.
        line = deque([0])
        while line:
            parent = line.popleft()
            for b, node in children[parent].items():
                line.append(node)
                if is_piece[node]:
                    fail[node], pops[node] = 0, 1
                else:
                    at, popped = fail[parent], pops[parent]
                    while b not in children[at]:
                        popped += pops[at]
                        at = fail[at]
                    fail[node], pops[node] = children[at][b], popped
        # What is left at a word's end: the pieces of the path itself.
        rest = [0] * len(children)
        order = deque([0])
        while order:
            node = order.popleft()
            if node:
                rest[node] = pops[node] + (rest[fail[node]] if fail[node] else 0)
            order.extend(children[node].values())
        self.children, self.fail, self.pops, self.rest = children, fail, pops, rest

    def count(self, word: bytes) -> int:
        children, fail, pops = self.children, self.fail, self.pops
        node = total = 0
        for b in word:
            step = children[node].get(b)
            while step is None:
                total += pops[node]
                node = fail[node]
                step = children[node].get(b)
            node = step
        return total + self.rest[node]


def _table(path: str) -> WordTable:
    automaton = LongestMatch(load_pieces(path))
    return WordTable(lambda ws: np.fromiter((automaton.count(b" " + w) for w in ws), np.int64, len(ws)))


def count_tokens(df: DataFrame, path: str | None = None, text: str = "text") -> DataFrame:
    """``df`` without ``text``, with n_words, n_tokens and max_word_tokens (which replace columns of these names)."""
    from pyspark.sql.pandas.types import to_arrow_schema

    ship(df.sparkSession)
    path = path or vocabulary_path()
    made = ["n_words", "n_tokens", "max_word_tokens"]
    kept = [c for c in df.columns if c not in (*made, text)]
    schema = T.StructType([*[df.schema[c] for c in kept], *[T.StructField(c, T.LongType()) for c in made]])
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = held(("token counts", path), lambda: _table(path))
        for part in in_portions(batches, text):
            split = [t.split() if t else [] for t in as_bytes(part.column(len(kept)))]
            sizes = np.fromiter(map(len, split), np.int64, len(split))
            out = [sizes, np.zeros_like(sizes), np.zeros_like(sizes)]
            if sizes.any():
                counts, some = table.lookup([w for ws in split for w in ws]), np.flatnonzero(sizes)
                begins = (np.cumsum(sizes) - sizes)[some]
                out[1][some], out[2][some] = np.add.reduceat(counts, begins), np.maximum.reduceat(counts, begins)
            yield pa.RecordBatch.from_arrays([*[part.column(i) for i in range(len(kept))], *[pa.array(v, pa.int64()) for v in out]], schema=arrow)

    return df.select(*kept, text).mapInArrow(run, schema)
