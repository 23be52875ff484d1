"""SimHash near-duplicates through a byte-position inverted index with count filtering.

A fingerprint has 64 bits, eight bytes.  Two fingerprints that differ in at most ``distance`` bits
differ in at most ``distance`` bytes, so they share at least ``8 - distance`` of the eight
(position, byte) postings: the guaranteed minimum.  Tallying single postings would meet at lists of
1/256 of all rows; a pair that reaches the minimum also shares every *combination* of postings out of
its matching positions, so the index is keyed by small sets of positions chosen such that each set of
``8 - distance`` positions contains one of them (a covering family, 20 triples for distance 4).
Within a posting list the shared positional bytes of each pair are tallied, pairs under the minimum
are dropped and the rest is verified by exact bit counts.

Skew and output size: equal fingerprints are merged before indexing; a posting list returns a
spanning forest of its verified links (at most one edge for each member) and never its pairs; lists
longer than ``list_limit`` are split by one more position (every pair of a list has another matching
position in common), and what is still longer is dealt to blocks, every pair of which is a task of its own, so
memory and time of a task stay bounded.  No list is capped and no row dropped.  Joins spread hot keys (many copies of
one fingerprint, hubs of the link graph).

Components are found by alternating contraction on edge tables; only rows of linked fingerprints
take part, and the driver sees counts alone.

Edge cases: null and blank texts have no words, their fingerprint is zero and they link like any
other; fewer than ``shingle`` words form one shingle; equal rows share fingerprint and component; a
null id counts as no candidate for the smallest id; other columns are ignored, whatever their names; an empty table gives an
empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from distsky.llm.shared import as_bytes, hot_limit, in_portions, mixed, release, spread_join, written
from distsky.sources.ship import ship

SHINGLE = 4
SEED = 42
DISTANCE = 4
LIST_LIMIT = 4_000
_BLOCK = 512


def fingerprints_of(words: list[bytes], shingle: int = SHINGLE, count: int = 1) -> list[int]:
    """64-bit SimHashes of lower-cased words; a bit is set if it is set in over half the shingle hashes.  The first is of
    the hashes themselves, the others of the hashes scrambled anew, so each is another throw at the same similarity."""
    if not words:
        return [0] * count
    line = b" ".join(words)
    if len(words) <= shingle:
        h = np.array([xxhash.xxh64_intdigest(line, SEED)], np.uint64)
    else:
        sizes = np.fromiter(map(len, words), np.int64, len(words)) + 1
        ends = np.cumsum(sizes)
        begins = (ends - sizes)[: len(words) - shingle + 1].tolist()
        stops = (ends[shingle - 1 :] - 1).tolist()
        digest = xxhash.xxh64_intdigest
        h = np.fromiter([digest(line[a:b], SEED) for a, b in zip(begins, stops, strict=True)], np.uint64, len(begins))
    out = []
    for k in range(count):
        some, set_in = mixed(h + np.uint64(k)) if k else h, np.zeros(64, np.int64)
        for i in range(0, len(some), 8192):
            set_in += np.unpackbits(some[i : i + 8192].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        bits = (2 * set_in > len(some)).astype(np.uint8)
        out.append(int(np.packbits(bits, bitorder="little").view("<u8")[0]))
    return out


def fingerprint(words: list[bytes], shingle: int = SHINGLE) -> int:
    return fingerprints_of(words, shingle)[0]


def _prints(shingle: int, count: int, schema: pa.Schema):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        for part in in_portions(batches, "sh_text"):
            prints = [fingerprints_of(t.lower().split(), shingle, count) if t else [0] * count for t in as_bytes(part.column("sh_text"))]
            columns = np.array(prints, np.uint64).reshape(-1, count).view(np.int64)
            yield pa.RecordBatch.from_arrays([part.column("sh_id"), *[pa.array(columns[:, k]) for k in range(count)]], schema=schema)

    return run


def fingerprints(df: DataFrame, text: str = "text", id_col: str = "doc_id", shingle: int = SHINGLE, count: int = 1) -> DataFrame:
    """(``id_col``, ``print``, ``print1``, ...): the fingerprints of every row as signed 64-bit numbers."""
    from pyspark.sql.pandas.types import to_arrow_schema

    ship(df.sparkSession)
    schema = T.StructType([T.StructField("sh_id", df.schema[id_col].dataType), *[T.StructField(f"print{k or ''}", T.LongType()) for k in range(count)]])
    return df.select(df[id_col].alias("sh_id"), df[text].alias("sh_text")).mapInArrow(_prints(shingle, count, to_arrow_schema(schema)), schema).withColumnRenamed("sh_id", id_col)


@lru_cache
def position_sets(distance: int) -> tuple[tuple[int, ...], ...]:
    """Sets of byte positions such that any ``8 - distance`` positions include one of the sets.

    For distance 4: positions form three parts in a ring, and every triple inside one part, or with two
    members in one part and one in the next, is taken (a Turan system, 20 triples); otherwise all sets
    of the guaranteed minimum itself."""
    need = 8 - distance
    if not 1 <= need <= 8:
        raise ValueError("the distance must be from 0 to 7")
    if need == 4:
        part = [0, 0, 0, 1, 1, 1, 2, 2]
        triples = []
        for t in combinations(range(8), 3):
            count = [sum(part[p] == k for p in t) for k in range(3)]
            if 3 in count or any(count[k] == 2 and count[(k + 1) % 3] == 1 for k in range(3)):
                triples.append(t)
        chosen = tuple(triples)
    else:
        chosen = tuple(combinations(range(8), need))
    assert all(any(set(c) <= set(m) for c in chosen) for m in combinations(range(8), need))
    return chosen


def _key(value: str, positions: tuple[int, ...]) -> F.Column:
    """The bytes at ``positions``, packed, above the number of the position set."""
    packed = None
    for p in positions:
        byte = F.shiftrightunsigned(F.col(value), 8 * p).bitwiseAND(F.lit(255))
        packed = byte if packed is None else F.shiftleft(packed, 8).bitwiseOR(byte)
    return packed.cast("long")


def linked(values: np.ndarray, distance: int) -> list[tuple[int, int]]:
    """A spanning forest, as index pairs, of all pairs of ``values`` within ``distance`` bits.

    Blocks of rows against all later rows: the shared positional bytes are tallied first and only
    pairs at the guaranteed minimum have their bits counted.  Memory is a block by the list."""
    n = len(values)
    parent = np.arange(n)

    def root(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    edges = []
    as_bytes_ = values.view(np.uint8).reshape(n, 8)
    for a in range(0, n, _BLOCK):
        for b in range(a, n, 8 * _BLOCK):
            left, right = values[a : a + _BLOCK], values[b : b + 8 * _BLOCK]
            tally = np.zeros((len(left), len(right)), np.int8)
            for p in range(8):
                tally += as_bytes_[a : a + _BLOCK, p][:, None] == as_bytes_[b : b + 8 * _BLOCK, p][None, :]
            i, j = np.nonzero(tally >= 8 - distance)
            later = a + i < b + j
            i, j = i[later], j[later]
            near = np.bitwise_count(left[i] ^ right[j]) <= distance
            for x, y in zip((a + i[near]).tolist(), (b + j[near]).tolist(), strict=True):
                rx, ry = root(x), root(y)
                if rx != ry:
                    parent[max(rx, ry)] = min(rx, ry)
                    edges.append((x, y))
    return edges


_EDGES = T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])
_ARROW_EDGES = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def _forest(values: np.ndarray, distance: int) -> list[tuple[int, int]]:
    values = np.unique(values).view(np.uint64)
    signed = values.view(np.int64)
    return [(int(signed[x]), int(signed[y])) for x, y in linked(values, distance)]


def _list_edges(keys: list[str], distance: int):
    """Rows sorted by list -> a spanning forest of each list.  A list's rows are in memory with one batch; lists of two, by
    far the most, are compared all at once."""

    def process(table: pa.Table, cuts: np.ndarray) -> Iterator[pa.RecordBatch]:
        values = table.column("print").to_numpy()
        sizes = np.diff(cuts)
        first = cuts[:-1][sizes == 2]
        left, right = values[first], values[first + 1]
        tally = (left.view(np.uint8).reshape(-1, 8) == right.view(np.uint8).reshape(-1, 8)).sum(axis=1) if len(first) else np.zeros(0, np.int64)
        near = (left != right) & (tally >= 8 - distance) & (np.bitwise_count(left.view(np.uint64) ^ right.view(np.uint64)) <= distance)
        pairs = [(np.minimum(left[near], right[near]), np.maximum(left[near], right[near]))]
        more = [e for a, b in zip(cuts[:-1][sizes > 2].tolist(), cuts[1:][sizes > 2].tolist(), strict=True) for e in _forest(values[a:b], distance)]
        if more:
            pairs.append(tuple(np.array(x, np.int64) for x in zip(*more, strict=True)))
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([p[i] for p in pairs])) for i in (0, 1)], schema=_ARROW_EDGES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            table = pa.Table.from_batches([*held, batch]).combine_chunks()
            change = np.zeros(table.num_rows - 1, bool)
            for k in keys:
                v = table.column(k).to_numpy()
                change |= v[1:] != v[:-1]
            cuts = np.flatnonzero(change) + 1
            if len(cuts):
                last = int(cuts[-1])
                yield from process(table, np.concatenate([[0], cuts]))
                held = table.slice(last).to_batches()
            else:
                held = table.to_batches()
        if held:
            table = pa.Table.from_batches(held).combine_chunks()
            yield from process(table, np.array([0, table.num_rows]))

    return run


def _by_list(rows: DataFrame, keys: list[str], distance: int) -> DataFrame:
    return rows.select("print", *keys).repartition(*keys).sortWithinPartitions(*keys).mapInArrow(_list_edges(keys, distance), _EDGES)


def links(prints: DataFrame, distance: int = DISTANCE, list_limit: int = LIST_LIMIT) -> DataFrame:
    """Edges (a, b) between different fingerprints of ``prints`` (column ``print``, distinct rows): a
    spanning forest of each posting list, whose union connects exactly what the full link graph connects."""
    ship(prints.sparkSession)
    sets = position_sets(distance)
    keyed = prints.select("print", F.explode(F.array(*[F.struct(F.lit(i).alias("set"), _key("print", s).alias("bytes")) for i, s in enumerate(sets)])).alias("k")).select("print", "k.set", "k.bytes")
    total, keys = prints.count() * len(sets), ["set", "bytes"]
    large = keyed.groupBy(*keys).agg(F.count(F.lit(1)).alias("members")).where(F.col("members") > list_limit)
    if large.isEmpty():
        return _by_list(keyed, keys, distance).distinct()
    hot = hot_limit(total)  # at most shared.HOT_SHARE lists are longer
    short = keyed.join(F.broadcast(large.where(F.col("members") > hot).select(*keys)), keys, "left_anti").join(large.where(F.col("members") <= hot).select(*keys), keys, "left_anti")
    edges = _by_list(short, keys, distance)
    long = spread_join(keyed, large, keys, total, "members", "left_semi")
    if all(len(s) < 8 - distance for s in sets):
        more = []
        for i, s in enumerate(sets):
            rest = [p for p in range(8) if p not in s]
            more.append(F.when(F.col("set") == i, F.array(*[F.struct(F.lit(p).alias("at"), _key("print", (p,)).alias("byte")) for p in rest])))
        long, keys = long.select("print", "set", "bytes", F.explode(F.coalesce(*more)).alias("m")).select("print", "set", "bytes", "m.at", "m.byte"), [*keys, "at", "byte"]
    long = written(long, "long-lists")
    lists = long.groupBy(*keys).agg(F.count(F.lit(1)).alias("members")).where("members > 1").withColumn("blocks", F.ceil(F.col("members") / F.lit(list_limit)).cast("int"))
    # blocks by hash; every pair of blocks (a block with itself too) is a group of at most about two limits
    dealt = spread_join(long, lists, keys, long.count(), "members").withColumn("own", F.pmod(F.xxhash64("print"), F.col("blocks")).cast("int"))
    pairs = dealt.select("print", *keys, "own", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    pairs = pairs.select("print", *keys, F.least("own", "other").alias("low"), F.greatest("own", "other").alias("high"))
    return edges.unionByName(_by_list(pairs, [*keys, "low", "high"], distance)).distinct()


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) of every node of the edge table (columns a, b): root is the smallest node reachable.

    Alternates two contractions until nothing changes: each node's larger neighbours move to its
    smallest neighbour, then its smaller ones do.  Every round is written to the shared folder; the
    number of edges never grows."""

    def star(e: DataFrame, large: bool) -> DataFrame:
        both = e.select("a", "b").unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b"))) if large else e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("low"), F.count(F.lit(1)).alias("degree"))
        joined = spread_join(both, low, ["a"], 2 * edge_count, "degree")
        low = low.drop("degree")
        if large:
            out = joined.where("b > a").select(F.col("b").alias("a"), F.col("low").alias("b"))
        else:
            out = joined.select(F.col("b").alias("a"), F.col("low").alias("b")).unionByName(low.select("a", F.col("low").alias("b")))
        return out.where("a <> b").distinct()

    state = written(edges.where("a <> b"), "links")
    before, edge_count = None, state.count()  # no round makes more edges than it has
    for _ in range(max_rounds):
        state = written(star(star(state, True), False), "links")
        now = tuple(state.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return state.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(state.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def _more_links(prints: DataFrame, k: int, distance: int) -> DataFrame:
    """Edges between first fingerprints whose texts are linked, or equal, by their ``k``-th one."""
    name = f"print{k}"
    both = prints.select("print", F.col(name).alias("other")).distinct()
    named = both.groupBy("other").agg(F.min("print").alias("named"), F.count(F.lit(1)).alias("size"))
    equal = spread_join(both, named.where("size > 1"), ["other"], both.count(), "size").where("print <> named").select(F.col("named").alias("a"), F.col("print").alias("b"))
    found = links(named.select(F.col("other").alias("print")), distance)
    ends = [named.select(F.col("other").alias(end), F.col("named").alias(f"{end}_named")) for end in ("a", "b")]
    over = found.join(ends[0], "a").join(ends[1], "b").select(F.col("a_named").alias("a"), F.col("b_named").alias("b"))
    return equal.unionByName(over).where("a <> b")


def near_duplicates(df: DataFrame, text: str = "text", id_col: str = "doc_id", distance: int = DISTANCE, shingle: int = SHINGLE, count: int = 1) -> DataFrame:
    """One row for each row of ``df``: ``id_col``, fingerprint (16 hex digits), component_id (the smallest
    id reachable over links of at most ``distance`` differing bits).

    ``count``: with more than one fingerprint a text, two texts are linked if any of theirs are; a pair whose first
    fingerprints happen to lie far apart gets further throws, so more pairs of a given similarity are found."""
    prints = written(fingerprints(df, text, id_col, shingle, count), "fingerprints")
    own = prints.groupBy("print").agg(F.min(id_col).alias("low"), F.count(F.lit(1)).alias("copies"))
    edges = links(own.select("print"), distance)
    for k in range(1, count):
        edges = edges.unionByName(written(_more_links(prints, k, distance), "more-links"))
    found = components(edges.distinct() if count > 1 else edges)
    member = found.join(own, found["node"] == own["print"]).select("root", "print", "low")
    lowest = member.groupBy("root").agg(F.min("low").alias("component_id"))
    named = member.join(lowest, "root").select("print", "component_id")
    by_print = own.join(named, "print", "left").select("print", "copies", F.coalesce("component_id", "low").alias("component_id"))
    return spread_join(prints, by_print, ["print"], prints.count(), "copies").select(id_col, F.lower(F.lpad(F.hex("print"), 16, "0")).alias("fingerprint"), "component_id")
