"""What the operators of this subpackage share: exact word splitting, word hashes,
storage for cut lineage, and sub-batches of bounded size.

Words are ``[^\\x20\\x09-\\x0D]+`` everywhere.  ``bytes.split()`` without an argument splits
at exactly these six bytes, so a text is split as UTF-8 bytes and never decoded.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from functools import lru_cache
from typing import TypeVar

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from distsky.sources.storage import new_path

T = TypeVar("T")

#: Java regular expressions of one separator run and of one word.
SPACE_RUN = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"
_TRIMMED = " \t\n\x0b\f\r"

#: Words that a worker's cache holds before it starts anew; bounds its memory, not its results.
CACHE_WORDS = 250_000

#: a key is hot if it has more than one in HOT_SHARE of all rows, and more than HOT_ROWS
HOT_SHARE, HOT_ROWS = 1_000, 5_000


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/pages.parquet")


def words_column(text: Column) -> Column:
    """The words of a text as an array; null and blank texts give an empty array."""
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(_TRIMMED))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE_RUN))


#: DataFrames that :func:`discard` may delete, with their folders
_PATHS: dict[int, tuple[DataFrame, str]] = {}


def written(df: DataFrame, name: str, brief: bool = False) -> DataFrame:
    """Cut the lineage: write to the shared folder and read back (survives lost executors).  What is ``brief`` may be given to
    :func:`discard` later; the rest goes when the driver ends."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    if brief:
        _PATHS[id(out)] = (out, path)
    return out


def hot_limit(total: int) -> int:
    """Rows beyond which a key of a table of ``total`` rows is hot."""
    return max(HOT_ROWS, total // HOT_SHARE)


def spread_join(left: DataFrame, right: DataFrame, keys: list[str], total: int, size: str, how: str = "inner") -> DataFrame:
    """``left`` joined with ``right`` (one row for each key), whose column ``size`` says how many rows of ``left`` a key has.
    Sizes add up to at most ``total``, so at most HOT_SHARE keys are hot; these are broadcast and their rows stay put."""
    limit = hot_limit(total)
    if total <= limit:
        return left.join(right.drop(size), keys, how)
    hot, cool = right.where(F.col(size) > limit), right.where(F.col(size) <= limit).drop(size)
    others = left.join(F.broadcast(hot.select(*keys)), keys, "left_anti")
    return left.join(F.broadcast(hot.drop(size)), keys, how).unionByName(others.join(cool, keys, how))


def discard(df: DataFrame) -> None:
    """Deletes what :func:`written` wrote for just this DataFrame, once all that reads it has been written itself."""
    path = _PATHS.pop(id(df), None)
    if path is not None and path[0] is df:
        where = df.sparkSession.sparkContext._jvm.org.apache.hadoop.fs.Path(path[1])
        where.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


class WordHashes(dict):
    """word (bytes) -> XXH64; filled on demand and emptied when full."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= CACHE_WORDS:
            self.clear()
        value = self[word] = xxhash.xxh64_intdigest(word)
        return value

    def of(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


_HELD: dict[tuple, object] = {}
#: fixed values of the C library's mallopt
_TRIM_THRESHOLD, _MAP_THRESHOLD = -1, -3


def held(key: tuple, make: Callable[[], T]) -> T:
    """What this worker keeps from one batch to the next.  Only the latest key's is kept, so that the operators
    of a chain, which share their workers, do not add up in memory."""
    if key not in _HELD:
        release()
        _HELD[key] = make()
    return _HELD[key]


def release() -> None:
    """Frees what the worker keeps, and gives it back to the system; operators that keep nothing begin with it."""
    _HELD.clear()
    pa.default_memory_pool().release_unused()
    libc = _libc()
    if libc is not None:
        libc.malloc_trim(0)


@lru_cache
def _libc() -> ctypes.CDLL | None:
    """The C library, told to map arrays of a megabyte or more on their own, so that a freed one leaves the process at once
    and a worker's memory does not grow with the operators it has served; None where it is another library."""
    try:
        libc = ctypes.CDLL("libc.so.6")
        libc.mallopt(_MAP_THRESHOLD, 1 << 20)
        libc.mallopt(_TRIM_THRESHOLD, 1 << 20)
        libc.malloc_trim  # noqa: B018 - missing in other libraries
    except (OSError, AttributeError):
        return None
    return libc


def word_hashes(words: list[bytes]) -> np.ndarray:
    """XXH64 of each word, through this worker's cache."""
    return held(("word hashes",), WordHashes).of(words)


def as_bytes(column: pa.Array) -> list[bytes | None]:
    """Python bytes of a string column without decoding."""
    if pa.types.is_string(column.type):
        column = column.cast(pa.binary())
    elif pa.types.is_large_string(column.type):
        column = column.cast(pa.large_binary())
    return column.to_pylist()


def in_portions(batches: Iterator[pa.RecordBatch], column: str, most_bytes: int = 2_000_000) -> Iterator[pa.RecordBatch]:
    """Re-cut Arrow batches so that ``column`` holds about ``most_bytes`` in each (at least one row)."""
    for batch in batches:
        sizes = pc.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        ends = np.cumsum(sizes)
        start = 0
        while start < batch.num_rows:
            base = ends[start - 1] if start else 0
            stop = max(start + 1, int(np.searchsorted(ends, base + most_bytes, side="right")))
            yield batch.slice(start, stop - start)
            start = stop


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values (the usual xor-shift-multiply finisher)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))
