"""Substring dedup by prefix-partitioned suffix trees over words.

A *window* is ``window`` consecutive words of one document.  Every word covered by a window whose
word sequence also starts anywhere else is removed.  The suffix that starts at each window start
is a leaf of a generalised suffix tree; a window repeats exactly if its leaf hangs below an internal node of word
depth >= ``window``.  The tree is never whole anywhere: it is cut into subtrees by prefixes.

How the tree is split up
    1. *Sparse suffixes.*  Each window selects its anchor: the leftmost smallest hash among its
       ``ANCHOR``-word grams.  Equal windows select equal anchors at equal places, so the anchor
       gram is the prefix under which all suffixes that could share a deep node meet.  Consecutive
       windows with one anchor form a *context* (its words are one row).
    2. *Vertical partition.*  Anchor grams are counted with map-side combine; a prefix with one
       suffix has no internal node below it and its rows go no further.
    3. Equal contexts are merged (counted) before any text moves.  A context that occurs twice is
       repeated as a whole and a context alone under its prefix needs no tree.
    4. *Variable-length prefixes.*  A prefix with more than ``group_limit`` different contexts is extended: its windows
       get prefixes of ``STEPS`` words, as many as it takes until at most ``group_limit`` suffixes share one.
       What is still too large at the whole window is one node of equal suffixes, and a (map-side combined) count tells.
    5. *Memory-sized groups.*  Small prefixes are gathered until their words fill ``TREE_WORDS``; of each group
       the suffixes are sorted (ranks doubled), neighbours' longest common prefixes taken, and the subtrees' internal
       nodes are the intervals of the common prefixes (:func:`subtree`); the deep ones are the repeats.
    6. The repeated window starts go back to the documents as (start, bit mask) pairs; the spans that their windows
       cover are the maximal repeated passages.

Contexts are identified by 128 hash bits, suffixes that share a whole extended window by 192; the subtrees compare the
words themselves.

Skew: keys with more than a thousandth of all rows (so at most a thousand keys) are joined by broadcast, all others by
their hash.

Edge cases: null text is a text without words; fewer than ``window`` words are never removed; equal
rows (same id, same text) count as separate places, so each repeats the other; overlapping
occurrences inside one document count; ids may be null or repeated; other columns pass through under any name, those
named like a result are replaced; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from distsky.llm.shared import as_bytes, discard, hot_limit, in_portions, mixed, spread_join, word_hashes, written
from distsky.sources.ship import ship

WINDOW = 35
ANCHOR = 12
GROUP_LIMIT = 5_000
#: lengths, in words, to which a prefix with too many suffixes is extended, before the whole window
STEPS = (18, 26)
#: words of one memory-sized group of subtrees (some 40 bytes a word while it is built)
TREE_WORDS = 150_000
_BASE = np.uint64(0x9E3779B97F4A7C15)

_PLACES = T.StructType([
    T.StructField("sd_k1", T.LongType()), T.StructField("sd_k2", T.LongType()), T.StructField("anchor", T.LongType()),
    T.StructField("context", T.LongType()), T.StructField("lo", T.IntegerType()), T.StructField("starts", T.IntegerType()),
])


def _gram_hashes(h: np.ndarray, size: int) -> np.ndarray:
    """Polynomial hashes of all ``size``-grams, by doubling."""
    have: dict[int, np.ndarray] = {1: h}
    span = 1
    with np.errstate(over="ignore"):
        power = {1: _BASE}
        while span * 2 <= size:
            a = have[span]
            have[span * 2] = a[:-span] * power[span] + a[span:] if len(a) > span else a[:0]
            power[span * 2] = power[span] * power[span]
            span *= 2
        out, done = have[span], span
        while done < size:
            span = 1 << ((size - done).bit_length() - 1)
            n = len(h) - done - span + 1
            out = out[: max(n, 0)] * power[span] + have[span][done : done + max(n, 0)]
            done += span
    return out


def _leftmost_min(v: np.ndarray, span: int) -> np.ndarray:
    """Position of the leftmost smallest value of each run of ``span`` values."""

    def joined(v1: np.ndarray, p1: np.ndarray, v2: np.ndarray, p2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        right = v2 < v1
        return np.where(right, v2, v1), np.where(right, p2, p1)

    have = {1: (v, np.arange(len(v)))}
    s = 1
    while s * 2 <= span:
        a, p = have[s]
        have[s * 2] = joined(a[:-s], p[:-s], a[s:], p[s:])
        s *= 2
    (a, p), done = have[s], s
    while done < span:
        s = 1 << ((span - done).bit_length() - 1)
        b, q = have[s]
        n = len(v) - done - s + 1
        a, p = joined(a[:n], p[:n], b[done : done + n], q[done : done + n])
        done += s
    return p


def contexts_of(h: np.ndarray, doc: np.ndarray, window: int, anchor: int) -> tuple[np.ndarray, ...]:
    """Of concatenated word hashes with their document numbers: (first word, number of window
    starts, anchor hash, context hash) of each context.  Windows never cross a document's end."""
    n = len(h) - window + 1
    if n <= 0:
        e = np.zeros(0, np.int64)
        return e, e, e, e
    grams = mixed(_gram_hashes(h, anchor))
    whole = _gram_hashes(h, window)
    at = _leftmost_min(grams, window - anchor + 1)[:n]
    valid = np.flatnonzero(doc[:n] == doc[window - 1 :])
    if not len(valid):
        e = np.zeros(0, np.int64)
        return e, e, e, e
    cut = np.flatnonzero((np.diff(at[valid]) != 0) | (np.diff(valid) != 1) | (np.diff(doc[valid]) != 0)) + 1
    first = np.concatenate(([0], cut))
    lo, last = valid[first], valid[np.concatenate((cut, [len(valid)])) - 1]
    count = last - lo + 1
    with np.errstate(over="ignore"):
        context = mixed(mixed(whole[lo]) + np.uint64(3) * mixed(whole[last] ^ np.uint64(0x5851F42D4C957F2D)) + count.astype(np.uint64))
    return lo, count, grams[at[lo]].view(np.int64), context.view(np.int64)


def _places(window: int, anchor: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in in_portions(batches, "sd_text"):
            texts = as_bytes(part.column("sd_text"))
            split = [t.split() if t else [] for t in texts]
            split = [w if len(w) >= window else [] for w in split]
            sizes = np.fromiter(map(len, split), np.int64, len(split))
            if not sizes.any():
                continue
            h = np.concatenate([word_hashes(w) for w in split if w])
            doc = np.repeat(np.arange(len(split)), sizes)
            begin = np.cumsum(sizes) - sizes
            lo, count, key, context = contexts_of(h, doc, window, anchor)
            row = doc[lo]
            yield pa.RecordBatch.from_arrays(
                [part.column("sd_k1").take(pa.array(row)), part.column("sd_k2").take(pa.array(row)), pa.array(key), pa.array(context), pa.array((lo - begin[row]).astype(np.int32)), pa.array(count.astype(np.int32))],
                names=_PLACES.names,
            )

    return run


_TEXTS = T.StructType([
    T.StructField("prefix", T.LongType()), T.StructField("anchor", T.LongType()), T.StructField("context", T.LongType()),
    T.StructField("skip", T.IntegerType()), T.StructField("starts", T.IntegerType()), T.StructField("words", T.BinaryType()),
])


def _texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows with a text and the contexts wanted from it -> the contexts' words."""
    for part in in_portions(batches, "sd_text"):
        out: list[tuple] = []
        for text, wanted in zip(as_bytes(part.column("sd_text")), part.column("sd_wanted").to_pylist(), strict=True):
            words = text.split()
            out += [(w["anchor"], w["anchor"], w["context"], 0, w["starts"], b" ".join(words[w["lo"] : w["lo"] + w["span"]])) for w in wanted]
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary()), strict=True)], names=_TEXTS.names)


def _wide_schema(steps: tuple[int, ...]) -> T.StructType:
    hashes = [T.StructField(f"step{k}", T.LongType()) for k in range(len(steps))] + [T.StructField("whole1", T.LongType()), T.StructField("whole2", T.LongType())]
    return T.StructType([T.StructField("anchor", T.LongType()), T.StructField("context", T.LongType()), T.StructField("skip", T.IntegerType()), T.StructField("words", T.BinaryType()), *hashes])


def _windows(window: int, steps: tuple[int, ...]):
    """Contexts -> their windows, each with hashes of its longer and longer prefixes and two of the whole window."""
    names = _wide_schema(steps).names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in in_portions(batches, "words", 200_000):  # a context gives up to some twenty windows
            columns: list[list] = [[] for _ in names]
            for anchor, context, starts, data in zip(*(part.column(c).to_pylist() for c in ("anchor", "context", "starts", "words")), strict=True):
                words = data.split()
                h = word_hashes(words)
                found = [mixed(_gram_hashes(h, k))[:starts] for k in (*steps, window)] + [mixed(_gram_hashes(mixed(h), window))]
                columns[0] += [anchor] * starts
                columns[1] += [context] * starts
                columns[2] += range(starts)
                columns[3] += [b" ".join(words[i : i + window]) for i in range(starts)]
                for column, values in zip(columns[4:], found, strict=True):
                    column += values.view(np.int64).tolist()
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int32() if n == "skip" else pa.binary() if n == "words" else pa.int64()) for n, c in zip(names, columns, strict=True)], names=names)

    return run


def subtree(contexts: list[tuple[int, list[bytes]]], window: int, nodes: list[tuple[int, int, list[tuple[int, int]]]] | None = None) -> list[int]:
    """The subtrees of some prefixes.  ``contexts``: (window starts, words).  Returns, for each, the bit mask of its
    window starts whose suffix lies below an internal node of word depth >= ``window``.

    Suffixes are sorted by doubled ranks; the ranks also give the longest common prefix of neighbours, and the internal
    nodes are the intervals of these.  ``nodes`` receives each deep one: (depth, leaves, [(context, start), ...])."""
    masks = [0] * len(contexts)
    sizes = np.array([len(words) + 1 for _, words in contexts])
    begins = np.cumsum(sizes) - sizes
    number: dict[bytes, int] = {}
    text = np.zeros(int(sizes.sum()), np.int64)
    for k, (_, words) in enumerate(contexts):  # every context ends in a symbol of its own
        text[begins[k] : begins[k] + len(words)] = [number.setdefault(w, len(number)) for w in words]
    text[begins + sizes - 1] = len(number) + np.arange(len(contexts))
    ranks, span = [text], 1
    while span < int(sizes.max(initial=0)):
        rank = ranks[-1]
        ahead = np.zeros_like(rank)
        ahead[:-span] = rank[span:] + 1
        ranks.append(np.unique(rank * (int(rank.max()) + 2) + ahead, return_inverse=True)[1].astype(np.int64))
        span *= 2
    starts = np.array([n for n, _ in contexts])
    owner = np.repeat(np.arange(len(contexts)), starts)
    offset = np.arange(len(owner)) - np.repeat(np.cumsum(starts) - starts, starts)
    leaf = begins[owner] + offset
    order = np.argsort(ranks[-1][leaf], kind="stable")
    left, right = leaf[order[:-1]].copy(), leaf[order[1:]].copy()
    common = np.zeros(len(left), np.int64)
    for k in range(len(ranks) - 1, -1, -1):  # the length in binary, from the largest doubling down
        same = (right < len(text)) & (left < len(text))
        same[same] = ranks[k][left[same]] == ranks[k][right[same]]
        common[same] += 1 << k
        left[same] += 1 << k
        right[same] += 1 << k
    deep = common >= window
    below = np.zeros(len(order), bool)
    below[:-1] |= deep
    below[1:] |= deep
    for k in order[below].tolist():
        masks[owner[k]] |= 1 << int(offset[k])
    if nodes is not None:
        _intervals(common.tolist(), window, [(int(owner[k]), int(offset[k])) for k in order.tolist()], nodes)
    return masks


def _intervals(common: list[int], window: int, leaves: list[tuple[int, int]], out: list[tuple[int, int, list[tuple[int, int]]]]) -> None:
    """The internal nodes of at least ``window`` words, from the common prefixes of neighbours, by a stack of open ones."""
    open_: list[tuple[int, int]] = []  # (depth, first leaf)
    for i, depth in enumerate([*common, 0]):
        first = i
        while open_ and open_[-1][0] > depth:
            deeper, first = open_.pop()
            out.append((deeper, i + 1 - first, leaves[first : i + 1]))
        if depth >= window and (not open_ or open_[-1][0] < depth):
            open_.append((depth, first))


_MASKS = T.StructType([T.StructField("anchor", T.LongType()), T.StructField("context", T.LongType()), T.StructField("mask", T.LongType())])
_ARROW_MASKS = pa.schema([("anchor", pa.int64()), ("context", pa.int64()), ("mask", pa.int64())])


def _subtrees(window: int, most_words: int = TREE_WORDS):
    """Rows sorted by prefix -> masks.  Whole prefixes are gathered until they fill a group; a prefix alone is bounded
    by the group limit."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group: list[tuple] = []
        last: list[tuple] = []  # the prefix that is still arriving
        size = last_size = 0

        def built() -> pa.RecordBatch:
            masks = subtree([(starts, words) for _, _, _, starts, words in group], window)
            found = [(a, c, m << skip) for (a, c, skip, _, _), m in zip(group, masks, strict=True) if m]
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (zip(*found, strict=True) if found else ([], [], []))], schema=_ARROW_MASKS)

        prefix = None
        for batch in batches:
            for p, a, c, skip, starts, words in zip(*(batch.column(x).to_pylist() for x in _TEXTS.names), strict=True):
                if p != prefix:
                    if size + last_size > most_words and group:
                        yield built()
                        group, size = [], 0
                    group, size = group + last if last else group, size + last_size
                    last, last_size, prefix = [], 0, p
                words = words.split()
                last.append((a, c, skip, starts, words))
                last_size += len(words)
        if size + last_size > most_words and group:
            yield built()
            group = []
        group = group + last
        if group:
            yield built()

    return run


def covered(n_words: int, marks: list[dict], window: int) -> np.ndarray:
    """Which words lie in a marked window."""
    edge = np.zeros(n_words + 1, np.int64)
    lo = np.array([m["lo"] for m in marks], np.int64)
    mask = np.array([m["mask"] for m in marks], np.int64)
    for i in range(63):
        if not (mask >> i).any():
            break
        s = lo[(mask >> i) & 1 == 1] + i
        np.add.at(edge, s, 1)
        np.add.at(edge, s + window, -1)
    return np.cumsum(edge[:-1]) > 0


def _cut(window: int, text: str, carried: list[str], arrow: pa.Schema):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in in_portions(batches, "sd_text"):
            n_words, n_removed, kept = [], [], []
            for data, marks in zip(as_bytes(part.column("sd_text")), part.column("sd_marks").to_pylist(), strict=True):
                words = data.split() if data else []
                n_words.append(len(words))
                gone = covered(len(words), marks, window) if marks else None
                n_removed.append(int(gone.sum()) if marks else 0)
                kept.append(b" ".join([w for w, g in zip(words, gone.tolist(), strict=True) if not g] if marks else words))
            own = {"n_words": pa.array(n_words, pa.int64()), "n_removed": pa.array(n_removed, pa.int64()), "kept_text": pa.array(kept, pa.binary()).cast(pa.string()), "kept_sha256": pa.array([hashlib.sha256(k).hexdigest() for k in kept])}
            yield pa.RecordBatch.from_arrays([own[f.name] if f.name in own else part.column(f"sd_c{carried.index(f.name)}") for f in arrow], schema=arrow)

    return run


def remove_repeats(df: DataFrame, text: str = "text", id_col: str = "doc_id", window: int = WINDOW, anchor: int = ANCHOR, group_limit: int = GROUP_LIMIT, steps: tuple[int, ...] = STEPS) -> DataFrame:
    """``df`` with n_words, n_removed, kept_text (kept words joined by one space) and kept_sha256; columns of
    these names in ``df`` are replaced."""
    from pyspark.sql.pandas.types import to_arrow_schema

    if not 1 <= anchor <= window or window - anchor > 61:
        raise ValueError("the anchor must be at most the window and at least the window less 61 words")
    steps = tuple(k for k in steps if k < window)
    ship(df.sparkSession)
    made = T.StructType([T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("kept_text", T.StringType()), T.StructField("kept_sha256", T.StringType())])
    carried = [c for c in df.columns if c not in made.names]
    base = df.select(F.xxhash64(df[id_col]).alias("sd_k1"), F.xxhash64(F.lit(1), df[text], df[id_col]).alias("sd_k2"), df[text].alias("sd_text"), *[df[c].alias(f"sd_c{i}") for i, c in enumerate(carried)])
    places = written(base.select("sd_k1", "sd_k2", "sd_text").mapInArrow(_places(window, anchor), _PLACES), "substring-places", brief=True)
    prefixes = places.groupBy("anchor").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    shared = written(spread_join(places, prefixes, ["anchor"], places.count(), "size", "left_semi").select(*_PLACES.names), "substring-shared")
    total = shared.count()
    discard(places)

    # equal places hold equal words, so whichever place first() takes is as good; all come from one row
    spot = F.first(F.struct("sd_k1", "sd_k2", "lo", "starts"))
    merged = written(shared.groupBy("anchor", "context").agg(F.count(F.lit(1)).alias("n"), spot.alias("at")).select("anchor", "context", "n", "at.*"), "substring-contexts")
    groups = merged.groupBy("anchor").agg(F.count(F.lit(1)).alias("size")).where("size > 1")

    def words_at(wanted: DataFrame) -> DataFrame:
        """The words of contexts: one text row for each document that shows some of them."""
        wanted = wanted.groupBy("sd_k1", "sd_k2").agg(F.collect_list(F.struct("anchor", "context", "lo", "starts", (F.col("starts") + (window - 1)).alias("span"))).alias("sd_wanted"))
        return base.select("sd_k1", "sd_k2", "sd_text").join(wanted, ["sd_k1", "sd_k2"]).drop("sd_k1", "sd_k2").mapInArrow(_texts, _TEXTS)

    def trees(rows: DataFrame) -> DataFrame:
        return rows.select(*_TEXTS.names).repartition("prefix").sortWithinPartitions("prefix").mapInArrow(_subtrees(window), _MASKS)

    masks = trees(words_at(merged.join(groups.where(F.col("size") <= group_limit).select("anchor"), "anchor", "left_semi")))
    large = groups.where(F.col("size") > group_limit)
    if not large.isEmpty():
        wide = words_at(spread_join(merged, large, ["anchor"], merged.count(), "size", "left_semi"))
        rest = written(wide.mapInArrow(_windows(window, steps), _wide_schema(steps)), "substring-windows")
        for k in range(len(steps)):
            keys, count = ["anchor", f"step{k}"], rest.count()
            sizes = rest.groupBy(*keys).agg(F.count(F.lit(1)).alias("size"))
            fit = rest.join(sizes.where((F.col("size") > 1) & (F.col("size") <= group_limit)).select(*keys), keys, "left_semi")
            masks = masks.unionByName(trees(fit.select(F.xxhash64(*keys).alias("prefix"), "anchor", "context", "skip", F.lit(1).alias("starts"), "words")))
            rest = written(spread_join(rest, sizes.where(F.col("size") > group_limit), keys, count, "size", "left_semi"), "substring-windows")
        keys = ["anchor", "whole1", "whole2"]
        equal = rest.groupBy(*keys).agg(F.count(F.lit(1)).alias("size")).where("size > 1")
        masks = masks.unionByName(spread_join(rest.select(*keys, "context", "skip"), equal, keys, rest.count(), "size", "left_semi").select("anchor", "context", F.expr("shiftleft(1L, skip)").alias("mask")))
    # whole contexts that occur twice; their number of places is known, so hot ones need no shuffle
    full = F.expr("shiftleft(1L, starts) - 1").alias("mask")
    masks = masks.unionByName(merged.where("n > 1").select("anchor", "context", full)).groupBy("anchor", "context").agg(F.bit_or("mask").alias("mask"))
    limit = hot_limit(total)
    hot = F.broadcast(merged.where(F.col("n") > limit).select("anchor", "context", full))  # at most shared.HOT_SHARE rows
    at_hot = shared.join(hot, ["anchor", "context"])
    others = shared.join(F.broadcast(merged.where(F.col("n") > limit).select("anchor", "context")), ["anchor", "context"], "left_anti").join(masks, ["anchor", "context"])
    marks = at_hot.unionByName(others).groupBy("sd_k1", "sd_k2").agg(F.collect_set(F.struct("lo", "mask")).alias("sd_marks"))  # a set: equal rows share their places
    schema = T.StructType([*[df.schema[c] for c in carried], *made])
    return base.join(marks, ["sd_k1", "sd_k2"], "left").mapInArrow(_cut(window, text, carried, to_arrow_schema(schema)), schema)


#: The whole query in DuckDB's SQL: every window as text, counted over all documents.
ORACLE = rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
words AS (SELECT r, i, w[i] AS word, CASE WHEN i + {WINDOW - 1} <= len(w) THEN array_to_string(w[i:i + {WINDOW - 1}], ' ') END AS g FROM (SELECT r, w, unnest(range(1, len(w) + 1)) AS i FROM d)),
counted AS (SELECT r, i, word, g IS NOT NULL AND count(*) OVER (PARTITION BY g) > 1 AS hit FROM words),
marked AS (SELECT r, i, word, coalesce(i - max(CASE WHEN hit THEN i END) OVER (PARTITION BY r ORDER BY i ROWS UNBOUNDED PRECEDING) < {WINDOW}, FALSE) AS gone FROM counted),
kept AS (SELECT r, count(*) FILTER (WHERE gone) AS n_removed, string_agg(word, ' ' ORDER BY i) FILTER (WHERE NOT gone) AS k FROM marked GROUP BY r)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(k, '')) AS kept_sha256 FROM d LEFT JOIN kept ON d.r = kept.r
"""
