"""General skylines on static attributes: several algorithm families, also by group."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from distsky.functions.dominance import signed, static_dominates
from distsky.operators import merge
from distsky.sources.ship import ship


def _dims(prefs: dict[str, str]) -> list[Column]:
    return [signed(F.col(c), way) for c, way in prefs.items()]


def skyline(df: DataFrame, prefs: dict[str, str], algo: str = "sort", by: tuple[str, ...] = ()) -> DataFrame:
    """Rows not dominated on ``prefs`` ({column: min|max}); with ``by``, within each group.

    ``sort``: monotone order then one filter pass, survivors meet in one pass; ``dnc``: the value space is divided at
    quantiles of the first attribute, skylines of the parts are merged in a tree; ``bnl``: a window of rows without an
    order; ``nn``: repeated nearest row to the corner, dropping what it dominates; ``index``: best-first over a packed
    tree of rectangles of attribute values; ``window``: two attributes in one sorted pass; ``pairs``: the definition
    as an anti join."""
    df = df.dropna(subset=list(prefs))
    if algo == "window":
        return two_attributes(df, prefs, by)
    if by:
        return grouped(df, prefs, by)
    if algo == "sort":
        return merge.nondominated(df, _dims(prefs), "auto")
    if algo == "dnc":
        return divide_and_conquer(df, prefs)
    if algo == "bnl":
        return block_nested(df, prefs)
    if algo == "nn":
        return nearest_first(df, prefs)
    if algo == "index":
        return best_first(df, prefs)
    if algo == "pairs":
        return df.alias("b").join(df.select(*prefs).distinct().alias("a"), static_dominates("a", "b", prefs), "left_anti")
    raise ValueError(f"unknown algorithm {algo}")


def divide_and_conquer(df: DataFrame, prefs: dict[str, str]) -> DataFrame:
    """Range partitions of the first attribute (sampled quantiles) are solved alone; then neighbours merge, two and two, in
    a tree of exchanges: a row of the upper half is only compared with rows of the lower half, never the other way."""
    n = len(prefs)
    rows = merge.with_dims(df, _dims(prefs))
    width = max(2, rows.sparkSession.sparkContext.defaultParallelism)
    local = merge.local_nondominated(rows.repartitionByRange(width, "dim0"), n, 0)
    return merge._tree(local, n, 0).select(*df.columns)


def best_first(df: DataFrame, prefs: dict[str, str]) -> DataFrame:
    """Branch and bound on attributes: each task packs its rows into a tree of rectangles and pops entries by the sum of
    their lower corner, testing them when they are put on the heap and when they leave it."""
    ship(df.sparkSession)
    n = len(prefs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        some = [b for b in batches if b.num_rows]
        if some:
            table = pa.Table.from_batches(some).combine_chunks()
            yield from table.take(pa.array(pop_tree(merge._matrix(table, n).astype(float)))).to_batches()

    rows = merge.with_dims(df, _dims(prefs))
    return rows.mapInArrow(run, rows.schema).repartition(1).mapInArrow(run, rows.schema).select(*df.columns)


def pop_tree(v: np.ndarray, fanout: int = 64) -> list[int]:
    """Numbers of the undominated rows of ``v``, by a heap over packed leaves and the rows of opened ones."""
    order = np.lexsort(v.T[::-1])
    leaves = [order[a : a + fanout] for a in range(0, len(order), fanout)]
    corners = np.array([v[leaf].min(axis=0) for leaf in leaves])
    found: list[int] = []
    known = np.zeros((0, v.shape[1]))

    def beaten(corner: np.ndarray) -> bool:
        return bool(((known <= corner).all(axis=1) & (known < corner).any(axis=1)).any())

    heap = [(float(c.sum()), tuple(c), -1, i) for i, c in enumerate(corners)]
    heapq.heapify(heap)
    while heap:
        _, corner, row, leaf = heapq.heappop(heap)
        if beaten(np.array(corner)):
            continue
        if row >= 0:
            found.append(row)
            known = np.concatenate([known, v[row][None, :]])
            continue
        for i in leaves[leaf].tolist():
            if not beaten(v[i]):
                heapq.heappush(heap, (float(v[i].sum()), tuple(v[i]), i, leaf))
    keep = merge.nondominated_mask(v[found])[0] if found else []  # rounding of a sum may bring a dominated row up first
    return [i for i, k in zip(found, keep, strict=True) if k]


def grouped(df: DataFrame, prefs: dict[str, str], by: tuple[str, ...]) -> DataFrame:
    """Skyline of each group in two steps: local survivors of each (group, salt), then of the group; a hot group's
    rows are spread over the salts and only survivors meet."""
    ship(df.sparkSession)
    n, schema = len(prefs), merge.with_dims(df, _dims(prefs)).schema

    def local(table: pa.Table) -> pa.Table:
        return table.filter(pa.array(merge.nondominated_mask(merge._matrix(table.combine_chunks(), n))[0])) if table.num_rows else table

    rows = merge.with_dims(df, _dims(prefs))
    first = rows.withColumn("salt", F.pmod(F.xxhash64(*df.columns), F.lit(16))).groupBy(*by, "salt").applyInArrow(lambda t: local(t.drop(["salt"])), schema)
    return first.groupBy(*by).applyInArrow(local, schema).select(*df.columns)


def two_attributes(df: DataFrame, prefs: dict[str, str], by: tuple[str, ...] = ()) -> DataFrame:
    """Two attributes: in order of the first, a row stays if its second is below the least second of all smaller firsts
    and equals the least of its own first."""
    (a, b), part = _dims(prefs), [F.col(c) for c in by] or [F.lit(0)]
    least = df.groupBy(*by, a.alias("w_a")).agg(F.min(b).alias("w_b"))
    before = F.min("w_b").over(Window.partitionBy(*part).orderBy("w_a").rowsBetween(Window.unboundedPreceding, -1))
    kept = least.withColumn("w_before", before).where("w_before is null or w_b < w_before").select(*[F.col(c).alias(f"w_{c}") for c in by], "w_a", "w_b")
    same = (a == F.col("w_a")) & (b == F.col("w_b"))
    for c in by:
        same = same & (F.col(c) == F.col(f"w_{c}"))
    return df.join(kept, same, "left_semi")


def block_nested(df: DataFrame, prefs: dict[str, str]) -> DataFrame:
    """Each row against a window of undominated rows, without sorting; then the partitions' windows in one."""
    ship(df.sparkSession)
    n = len(prefs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        window: pa.Table | None = None
        for batch in batches:
            new = pa.Table.from_batches([batch])
            if window is not None and window.num_rows and new.num_rows:
                a, b = merge._matrix(window, n), merge._matrix(new, n)
                new = new.filter(pa.array(~merge.dominated_by(b, a)[0]))
                window = window.filter(pa.array(~merge.dominated_by(a, merge._matrix(new, n))[0])) if new.num_rows else window
            if new.num_rows:
                m = merge._matrix(new, n)
                new = new.filter(pa.array(~merge.dominated_by(m, m)[0]))
            window = new if window is None else pa.concat_tables([window, new])
        if window is not None:
            yield from window.combine_chunks().to_batches()

    rows = merge.with_dims(df, _dims(prefs))
    return rows.mapInArrow(run, rows.schema).repartition(1).mapInArrow(run, rows.schema).select(*df.columns)


def nearest_first(df: DataFrame, prefs: dict[str, str]) -> DataFrame:
    """Repeatedly take the rows nearest to the ideal corner and drop what they dominate; on each task's rows first."""
    ship(df.sparkSession)
    n = len(prefs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        some = [b for b in batches if b.num_rows]
        if not some:
            return
        table = pa.Table.from_batches(some).combine_chunks()
        v = merge._matrix(table, n).astype(float)
        spread = np.where(v.max(axis=0) > v.min(axis=0), v.max(axis=0) - v.min(axis=0), 1)
        far = ((v - v.min(axis=0)) / spread).sum(axis=1)
        alive, chosen = np.ones(len(v), bool), np.zeros(len(v), bool)
        while alive.any():
            best = np.flatnonzero(alive)[far[alive].argmin()]
            equal = alive & (v == v[best]).all(axis=1)
            chosen |= equal
            alive &= ~(equal | ((v >= v[best]).all(axis=1) & (v > v[best]).any(axis=1)))
        # rounding of the normalised sum may bring a dominated row up first: confirm among the chosen
        rows = np.flatnonzero(chosen)
        keep = rows[merge.nondominated_mask(v[rows])[0]]
        yield from table.take(pa.array(keep)).to_batches()

    rows = merge.with_dims(df, _dims(prefs))
    return rows.mapInArrow(run, rows.schema).repartition(1).mapInArrow(run, rows.schema).select(*df.columns)
