"""Mixture-controlled packing: deficit round-robin over source queues.

Every document becomes token ids plus one end id.  Documents are dealt to shards by a hash of id and text; a
shard holds about ``shard_bytes`` of text whatever the size of the input.  Inside a shard each source
has a queue.  Window after window is filled: each source is credited its target share of the window and
sends as many tokens of its queue as it is owed, cutting documents where the credit ends; a source that is owed
fewer than ``LEAST_PIECE`` tokens waits, and what it was sent in excess or in lack (its deficit) is
carried into the next windows.  So every window has the target proportions as long as the queues last;
a queue that runs dry leaves its part to the others.

Deficits also cross shards without making these wait for each other: token totals per shard and source
are counted first (one small row each), prefix sums over shards (in two levels) give what each source is owed when a
shard begins (share x the tokens before - what it sent), and the shard pays that back evenly over all its windows.

Targets: weights by source, or by default each source's share of all tokens, so every window looks like
the corpus.  All documents are packed once.  A shard's last tokens go into sequences of powers of two, which need
no padding.

Edge cases: null text has only the end id; null is a source of its own; equal rows are packed each; null or
repeated ids are spread by their texts, rows with one id are ordered by their token ids; very long documents span many
windows (a shard grows by that document); other columns of the input are ignored, whatever their names; an empty table
gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from distsky.llm.bulk_bpe import BulkBpe
from distsky.llm.shared import as_bytes, held, in_portions
from distsky.sources.ship import ship

WINDOW = 4096
END_ID = 2
SHARD_BYTES = 16_000_000
#: tokens that a source is owed at least before it is served; keeps pieces from becoming tiny
LEAST_PIECE = 32
#: shards in one block of the two-level prefix sums
BLOCK_SHARDS = 1024
#: words a worker keeps encoded (about 100 MB); more than elsewhere, for encoding is the dearest thing to do again
ENCODED_WORDS = 400_000


def tokenizer_path() -> str:
    from distsky import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class WordIds:
    """Token ids of texts, each different word encoded once.  The vocabulary's rules drop white space and never
    join across it, so a text's ids are those of its words in turn.  The store is emptied when full."""

    def __init__(self, path: str, limit: int = ENCODED_WORDS):
        self.bpe, self.limit = BulkBpe(path), limit
        self._clear()

    def _clear(self) -> None:
        self.at: dict[bytes, int] = {}
        self.begin, self.size, self.ids = np.zeros(1024, np.int64), np.zeros(1024, np.int64), np.zeros(4096, np.uint32)
        self.used = 0  # of ``ids``; the words use len(self.at) of the others

    def _store(self, new: list[bytes]) -> None:
        ids, sizes = self.bpe.encode([w.decode("utf-8", "replace") for w in new])
        base, words, used = len(self.at), len(self.at) + len(new), self.used + len(ids)
        self.begin, self.size, self.ids = _room(self.begin, words), _room(self.size, words), _room(self.ids, used)
        self.begin[base:words], self.size[base:words] = self.used + np.cumsum(sizes) - sizes, sizes
        self.ids[self.used : used] = ids
        self.at.update(zip(new, range(base, words), strict=True))
        self.used = used

    def _index(self, words: list[bytes]) -> np.ndarray:
        """Places of different words."""
        index = np.fromiter(map(self.at.get, words, repeat(-1)), np.int64, len(words))
        missing = np.flatnonzero(index < 0)
        if len(missing):
            if self.at and len(self.at) + len(missing) > self.limit:
                self._clear()
                missing, index = np.arange(len(words)), np.zeros(len(words), np.int64)
            base = len(self.at)
            self._store([words[i] for i in missing.tolist()])
            index[missing] = base + np.arange(len(missing))
        return index

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(all ids in turn, number of ids of each text) of a string column."""
        lists = pc.ascii_split_whitespace(texts.fill_null(""))
        words, rows = lists.flatten(), pc.list_parent_indices(lists)
        full = pc.greater(pc.binary_length(words), 0)  # white space at an end leaves an empty word
        coded, rows = words.filter(full).dictionary_encode(), rows.filter(full).to_numpy()
        index = self._index(as_bytes(coded.dictionary))[coded.indices.to_numpy()]
        sizes = self.size[index]
        take = np.repeat(self.begin[index] - (np.cumsum(sizes) - sizes), sizes)
        take += np.arange(len(take))
        return self.ids[take], np.bincount(rows, sizes, len(texts)).astype(np.int64)


def _room(array: np.ndarray, least: int) -> np.ndarray:
    """The array, or a longer one that begins with it."""
    if least <= len(array):
        return array
    grown = np.empty(max(least, len(array) * 3 // 2), array.dtype)
    grown[: len(array)] = array
    return grown


def schedule(lengths: list[int], sources: list[int], shares: list[float], credits: list[float], window: int = WINDOW, least: int = LEAST_PIECE) -> list[tuple[int, int, int, int, int]]:
    """Deficit round-robin over queues.  Documents in queue order with lengths and source numbers; gives
    pieces (document, start, length, sequence, offset); sequences are full windows, then powers of two.

    ``credits``: tokens that a source is owed (or was sent too many) when this shard begins, paid back over all of it."""
    queues: dict[int, list[int]] = {}
    for d in range(len(lengths) - 1, -1, -1):
        queues.setdefault(sources[d], []).append(d)
    stock = {s: sum(lengths[d] for d in q) for s, q in queues.items()}
    left, pieces, sequence = sum(lengths), [], 0
    rate = {s: max(0.0, shares[s] + credits[s] / left) for s in queues}
    owed, start = dict.fromkeys(queues, 0.0), dict.fromkeys(queues, 0)
    while left:
        room = min(window, 1 << left.bit_length() - 1)
        whole = sum(rate[s] for s in stock)
        for s in stock:
            owed[s] += room * (rate[s] / whole if whole > 0 else stock[s] / left)
        take, free = {}, room
        for s in sorted(stock, key=lambda s: (-owed[s], s)):
            take[s] = min(int(owed[s]), stock[s], free) if owed[s] >= least else 0
            free -= take[s]
        while free:  # fractions, sources below a least piece and dry queues: whoever is owed most goes first
            s = max((s for s in stock if stock[s] > take[s]), key=lambda s: (owed[s] - take[s], -s))
            more = min(least, free, stock[s] - take[s])
            take[s], free = take[s] + more, free - more
        offset = 0
        for s, n in take.items():
            owed[s] -= n
            stock[s] -= n
            while n:
                d, at = queues[s][-1], start[s]
                some = min(n, lengths[d] - at)
                pieces.append((d, at, some, sequence, offset))
                offset, n, start[s] = offset + some, n - some, at + some
                if start[s] == lengths[d]:
                    queues[s].pop()
                    start[s] = 0
        stock = {s: n for s, n in stock.items() if n}
        left, sequence = left - room, sequence + 1
    return pieces


_TOTALS = T.StructType([T.StructField("shard", T.LongType()), T.StructField("pk_source", T.StringType()), T.StructField("tokens", T.LongType())])
_PIECES = ["start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]


def pack(df: DataFrame, path: str | None = None, text: str = "text", id_col: str = "doc_id", source: str = "source", weights: dict[str | None, float] | None = None, window: int = WINDOW, end_id: int = END_ID, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """One row for each piece: ``id_col``, start, length, ids_crc32 (of the ids as little-endian unsigned 32-bit),
    doc_tokens, sequence_id, offset."""
    ship(df.sparkSession)
    path = path or tokenizer_path()
    total = df.agg(F.coalesce(F.sum(F.coalesce(F.octet_length(df[text]), F.lit(0)) + 16), F.lit(0))).first()[0]
    shards = max(1, -(-int(total) // shard_bytes))
    named = F.coalesce(F.concat(F.lit("="), df[source].cast("string")), F.lit(""))  # never null: null differs from every name
    base = df.select(df[id_col].alias("pk_id"), named.alias("pk_source"), df[text].alias("pk_text"), F.pmod(F.xxhash64(df[id_col], df[text], F.lit(11)), F.lit(shards)).alias("shard"))

    # texts are encoded once; the ids travel in 16 bits (32 for large vocabularies) and one exchange serves both the
    # token totals and the packing
    kind = np.dtype("<u2") if BulkBpe(path).tokenizer.get_vocab_size() <= 1 << 16 else np.dtype("<u4")
    encoded_schema = T.StructType([T.StructField("pk_id", df.schema[id_col].dataType), T.StructField("pk_source", T.StringType()), T.StructField("shard", T.LongType()), T.StructField("pk_ids", T.BinaryType())])

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = held(("word ids", path), lambda: WordIds(path))
        for part in in_portions(batches, "pk_text", 3_000_000):
            ids, sizes = words.encode(part.column("pk_text"))
            raw, ends = ids.astype(kind).tobytes(), (np.cumsum(sizes) * kind.itemsize).tolist()
            column = pa.array([raw[a:b] for a, b in zip([0, *ends], ends, strict=False)], pa.binary())
            yield pa.RecordBatch.from_arrays([part.column("pk_id"), part.column("pk_source"), part.column("shard"), column], names=encoded_schema.names)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: dict[tuple[int, str | None], int] = {}
        for batch in batches:
            sizes = pc.binary_length(batch.column("pk_ids")).to_numpy(zero_copy_only=False) // kind.itemsize + 1
            for shard, s, n in zip(batch.column("shard").to_pylist(), batch.column("pk_source").to_pylist(), sizes.tolist(), strict=True):
                totals[shard, s] = totals.get((shard, s), 0) + n
            if len(totals) > 100_000:
                yield _total_rows(totals)
                totals = {}
        if totals:
            yield _total_rows(totals)

    dealt = base.select("pk_id", "pk_source", "shard", "pk_text").mapInArrow(encode, encoded_schema).repartition("shard")
    # these small rows have several uses; an exchange below a step that needs all their columns is one for all of them, so the
    # ids are counted once
    totals = dealt.mapInArrow(count, _TOTALS).groupBy("shard", "pk_source").agg(F.sum("tokens").alias("tokens"))
    totals = totals.repartition("shard", "pk_source").mapInArrow(_same, _TOTALS)
    if weights is None:
        share = totals.groupBy("pk_source").agg(F.sum("tokens").alias("weight"))
    else:
        given = F.coalesce(*[F.when(F.col("pk_source") == ("" if s is None else f"={s}"), F.lit(float(w))) for s, w in weights.items()], F.lit(0.0)) if weights else F.lit(1.0)
        share = totals.select("pk_source").distinct().withColumn("weight", given)
    everything = F.sum("weight").over(Window.partitionBy(F.lit(0)))  # one row for each source
    share = share.select("pk_source", F.when(everything > 0, F.col("weight") / everything).otherwise(F.lit(0.0)).alias("share"))
    before = _before(totals.groupBy("shard").agg(F.sum("tokens").alias("tokens")), [], "before").select("shard", "before")
    credits = (
        _before(totals, ["pk_source"], "sent")
        .join(before, "shard")
        .join(share, "pk_source")
        .select("shard", "pk_source", "share", (F.col("share") * F.col("before") - F.col("sent")).alias("credit"))
    )
    schema = T.StructType([T.StructField("pk_id", df.schema[id_col].dataType), *[T.StructField(c, T.LongType()) for c in _PIECES]])

    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(schema)

    def fill(key: tuple, docs: pa.Table, starts: pa.Table) -> pa.Table:
        names = sorted(starts.column("pk_source").to_pylist())
        number = {s: i for i, s in enumerate(names)}
        known = {r["pk_source"]: r for r in starts.to_pylist()}
        docs = docs.combine_chunks()
        order = docs.select(["pk_source", "pk_id", "pk_ids"]).sort_by([("pk_source", "ascending"), ("pk_id", "ascending"), ("pk_ids", "ascending")])
        if not order.num_rows:
            return arrow.empty_table()
        parts = [np.frombuffer(b, kind) for b in order.column("pk_ids").to_pylist()]
        ids, lengths = np.concatenate(parts), np.fromiter(map(len, parts), np.int64, len(parts))
        begins = np.cumsum(lengths) - lengths
        plan = schedule((lengths + 1).tolist(), [number[s] for s in order.column("pk_source").to_pylist()], [known[s]["share"] for s in names], [known[s]["credit"] for s in names], window)
        end = np.array([end_id], "<u4").tobytes()
        crcs = []
        for d, s, n, _, _ in plan:
            own = min(n, int(lengths[d]) - s)
            crc = zlib.crc32(ids[begins[d] + s : begins[d] + s + own].astype("<u4").tobytes())
            crcs.append(zlib.crc32(end, crc) if own < n else crc)
        d, s, n, q, o = (np.array(x, np.int64) for x in zip(*plan, strict=True))
        return pa.Table.from_arrays([order.column("pk_id").take(pa.array(d)), *[pa.array(x, pa.int64()) for x in (s, n, crcs, lengths[d] + 1, (key[0].as_py() << 32) + q, o)]], schema=arrow)

    return dealt.groupBy("shard").cogroup(credits.groupBy("shard")).applyInArrow(fill, schema).withColumnRenamed("pk_id", id_col)


def _same(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    yield from batches


def _before(totals: DataFrame, by: list[str], name: str) -> DataFrame:
    """``totals`` (shard, by..., tokens) with the sum of the tokens of earlier shards, in two levels: blocks of shards,
    then the shards of a block, so that no task sees more than a block or one row for each block."""
    rows = totals.withColumn("pk_block", F.floor(F.col("shard") / BLOCK_SHARDS))
    keys = [F.col(c) for c in by] or [F.lit(0)]
    earlier = lambda *part: Window.partitionBy(*part).rowsBetween(Window.unboundedPreceding, -1)
    blocks = rows.groupBy(*by, "pk_block").agg(F.sum("tokens").alias("pk_own"))
    blocks = blocks.select(*by, "pk_block", F.coalesce(F.sum("pk_own").over(earlier(*keys).orderBy("pk_block")), F.lit(0)).alias("pk_base"))
    inner = F.coalesce(F.sum("tokens").over(earlier(*keys, F.col("pk_block")).orderBy("shard")), F.lit(0))
    return rows.withColumn("pk_inner", inner).join(blocks, [*by, "pk_block"]).withColumn(name, F.col("pk_base") + F.col("pk_inner")).drop("pk_block", "pk_base", "pk_inner")


def _total_rows(totals: dict[tuple[int, str | None], int]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([k[0] for k in totals], pa.int64()), pa.array([k[1] for k in totals], pa.string()), pa.array(totals.values(), pa.int64())], names=_TOTALS.names)
