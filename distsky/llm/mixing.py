"""Mixing sources to target weights: capped water-filling and seeded repetitions, all native.

The size of the mix is a share of all words.  Sources get it in proportion to their weights; a source
whose part exceeds ``max_epochs`` times its own words is clamped there and the excess goes to the
others by weight until none is above.  That fixed point is found in closed form: with sources ordered
by capacity over weight the clamped ones are a prefix, and the water level of the rest follows from
prefix sums over a table with one row for each source.

A source's rate (target over words) is met by whole repetitions of all its documents and one more of
some of them.  Which ones: documents are ordered by a seeded hash and taken from the front until the
fraction is reached, so a source misses its target by less than one document.  The order is never
sorted as a whole: words are summed by hash bucket, the bucket in which the fraction ends is found, and
only documents of that one bucket are ranked.  The number of buckets grows with the number of rows, so that
a bucket stays small.

Words are counted once: rows, their size and their place in the order are written to the shared folder, and
everything else reads that.  Targets come back by a broadcast (one row for each source) as long as there
are at most ``BROADCAST_SOURCES`` sources, else by a join salted by the order.

Edge cases: null text has size 0; null is a source of its own and sorts last; a source without words
gets target 0; rows with equal (or null) ids are ordered by a hash of the text, rows equal in both by their place
in the written table, so no two rows tie and a source's target is met whatever the ids are; other columns
pass through under any name, those named like a result are replaced; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from distsky.llm.shared import WORD, written

SHARE = 1.5
MAX_EPOCHS = 2
CYCLE = (5, 2, 1)
SEED = 42
#: sources up to which their targets are broadcast (some 100 bytes each)
BROADCAST_SOURCES = 100_000
#: rows of a source that one bucket of the order should hold, and salts of the join beyond the broadcast
BUCKET_ROWS, SALTS = 20_000, 32


def cyclic_weights(sources: DataFrame, cycle: tuple[int, ...] = CYCLE) -> DataFrame:
    """(source, size) -> the same with ``weight``: the cycle repeats over sources by code point, null last."""
    order = Window.orderBy(F.col("source").asc_nulls_last())  # one row for each source
    return sources.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in cycle]), ((F.row_number().over(order) - 1) % len(cycle) + 1).cast("int")))


def water_filling(sources: DataFrame, share: float = SHARE, max_epochs: float = MAX_EPOCHS) -> DataFrame:
    """(source, size, weight) -> the same with ``target``: min(cap, level * weight), summing to ``share`` of all
    sizes (or to all caps, if these are less)."""
    everything = Window.partitionBy(F.lit(0))  # one row for each source
    order = Window.partitionBy(F.lit(0)).orderBy("ratio", F.col("source").asc_nulls_last())
    rising = order.rowsBetween(Window.unboundedPreceding, -1)
    cap = F.col("size") * F.lit(float(max_epochs))
    steps = sources.withColumn("ratio", F.when(F.col("weight") > 0, cap / F.col("weight")).otherwise(F.lit(0.0)))
    steps = steps.withColumn("mix_total", F.sum("size").over(everything) * F.lit(float(share))).withColumn("mix_rank", F.row_number().over(order))
    clamped, used = F.coalesce(F.sum(cap).over(rising), F.lit(0.0)), F.coalesce(F.sum("weight").over(rising), F.lit(0.0))
    steps = steps.withColumn("level_here", (F.col("mix_total") - clamped) / F.nullif(F.sum("weight").over(everything) - used, F.lit(0.0)))
    steps = steps.withColumn("level", F.min(F.when(F.col("level_here") <= F.col("ratio"), F.struct("mix_rank", "level_here"))).over(everything)["level_here"])
    return steps.withColumn("target", F.when(F.col("level").isNull(), cap).otherwise(F.least(cap, F.col("level") * F.col("weight")))).drop("ratio", "mix_total", "mix_rank", "level_here", "level")


def bucket_digits(rows: int) -> int:
    """Hex digits of the order that name a bucket: three at least, more as rows grow (eight at most)."""
    digits = 3
    while digits < 8 and rows >> 4 * digits > BUCKET_ROWS:
        digits += 1
    return digits


def mix(df: DataFrame, text: str = "text", id_col: str = "doc_id", source: str = "source", weights: DataFrame | None = None, share: float = SHARE, max_epochs: float = MAX_EPOCHS, seed: int = SEED, keep_text: bool = True) -> DataFrame:
    """``df`` (without ``text``, if ``keep_text`` is false) with size, source_size, target (of the source) and copies
    (how often the mix takes the row).

    ``weights``: (source, weight); by default :func:`cyclic_weights`."""
    made = ["size", "source_size", "target", "copies"]
    kept = [c for c in df.columns if c not in made and (keep_text or c != text)]
    # columns of the caller travel under numbers, so that none of them can clash
    size = F.coalesce(F.regexp_count(df[text], F.lit(WORD)), F.lit(0)).cast("long")
    order = F.concat(F.md5(F.concat_ws(":", F.lit(str(seed)), df[id_col].cast("string"))), F.lower(F.lpad(F.hex(F.xxhash64(df[text])), 16, "0")))
    rows = df.select(*[df[c].alias(f"mx_c{i}") for i, c in enumerate(kept)], df[source].alias("source"), size.alias("size"), order.alias("mx_key"), F.monotonically_increasing_id().alias("mx_row"))
    docs = written(rows, "mix")
    place = F.struct("mx_key", "mx_row")
    digits = bucket_digits(docs.count())
    docs = docs.withColumn("mx_bucket", F.substring("mx_key", 1, digits))
    sized = docs.select("source", "size", "mx_bucket", place.alias("mx_order"))
    buckets = sized.groupBy("source", "mx_bucket").agg(F.sum("size").alias("words"))
    sources = buckets.groupBy("source").agg(F.sum("words").alias("size"))
    weighed = cyclic_weights(sources) if weights is None else sources.join(weights.select(F.col("source").alias("mx_named"), F.col("weight").cast("double").alias("weight")), F.expr("source <=> mx_named"), "left").drop("mx_named").fillna(0.0, ["weight"])
    targets = water_filling(weighed, share, max_epochs)
    rate = F.col("target") / F.nullif(F.col("source_size"), F.lit(0))
    targets = targets.select("source", F.col("size").alias("source_size"), "target").withColumn("whole", F.coalesce(F.floor(rate), F.lit(0)).cast("long"))
    targets = written(targets.withColumn("extra", F.col("target") - F.col("whole") * F.col("source_size")), "mix-targets")
    few = targets.count() <= BROADCAST_SOURCES

    def small(table: DataFrame) -> DataFrame:
        return F.broadcast(table) if few else table

    # the bucket of each source in which the extra words end, and the words before it
    up_to = Window.partitionBy("source").orderBy("mx_bucket")  # as many rows for each source as there are buckets
    ends = buckets.withColumn("through", F.sum("words").over(up_to)).select(F.col("source").alias("b_source"), "mx_bucket", "words", "through").join(small(targets), F.expr("source <=> b_source"))
    edge = ends.where(F.col("through") > F.col("extra")).groupBy("source", "source_size", "target", "whole", "extra").agg(F.min(F.struct("mx_bucket", (F.col("through") - F.col("words")).alias("before"))).alias("e"))
    edge = targets.join(edge.select(F.col("source").alias("e_source"), F.col("e.mx_bucket").alias("edge"), F.col("e.before").alias("before")), F.expr("source <=> e_source"), "left").drop("e_source")
    # inside that bucket: rows in order until half of a row would be above
    inside = edge.where("edge is not null").select(F.col("source").alias("i_source"), F.col("edge"), F.col("before"), F.col("extra"))
    some = sized.join(small(inside), F.expr("source <=> i_source and mx_bucket = edge")).select("i_source", "mx_order", "before", "extra", F.col("size").alias("words"))
    ranked = some.withColumn("through", F.col("before") + F.sum("words").over(Window.partitionBy("i_source").orderBy("mx_order")))
    cut = ranked.where(F.col("through") - F.col("words") / 2 <= F.col("extra")).groupBy("i_source").agg(F.max("mx_order").alias("last"))
    edge = edge.join(cut, F.expr("source <=> i_source"), "left").select(F.col("source").alias("mx_source"), "source_size", "target", "whole", "edge", "last")
    if few:
        joined = docs.join(F.broadcast(edge), F.expr("source <=> mx_source"))
    else:
        salted = edge.withColumn("mx_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        joined = docs.withColumn("mx_own", F.pmod(F.xxhash64("mx_row"), F.lit(SALTS)).cast("int")).join(salted, F.expr("source <=> mx_source and mx_own = mx_salt"))
    extra = F.when(F.col("edge").isNull() | (F.col("mx_bucket") < F.col("edge")), 1).when((F.col("mx_bucket") == F.col("edge")) & (place <= F.col("last")), 1).otherwise(0)
    copies = F.least(F.col("whole") + F.when(F.col("target") >= F.col("whole") * F.col("source_size") + F.lit(1e-9), extra).otherwise(0), F.lit(int(max_epochs)))
    return joined.select(*[F.col(f"mx_c{i}").alias(c) for i, c in enumerate(kept)], "size", "source_size", "target", copies.cast("long").alias("copies"))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5('42:' || doc_id) AS h FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS n FROM d GROUP BY source),
w AS (SELECT source, n, n * 2.0::DOUBLE AS cap,
        [5.0, 2.0, 1.0][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1]::DOUBLE AS wt FROM s),
r AS (SELECT *, row_number() OVER (ORDER BY cap / wt, source NULLS LAST) AS k, (sum(n) OVER () * 1.5::DOUBLE) AS total, sum(wt) OVER () AS all_wt,
        coalesce(sum(cap) OVER (ORDER BY cap / wt, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0::DOUBLE) AS below,
        coalesce(sum(wt) OVER (ORDER BY cap / wt, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0::DOUBLE) AS below_wt FROM w),
l AS (SELECT min_by((total - below) / (all_wt - below_wt), k) AS level FROM r WHERE (total - below) / (all_wt - below_wt) <= cap / wt),
t AS (SELECT source, n, least(cap, level * wt) AS target FROM r, l),
u AS (SELECT *, CASE WHEN n > 0 THEN floor(target / n)::BIGINT ELSE 0 END AS whole FROM t),
c AS (SELECT d.doc_id, d.source, d.size, d.h, u.n, u.target, u.whole, u.target - u.whole * u.n AS extra,
        sum(d.size) OVER (PARTITION BY d.source ORDER BY d.h) AS through,
        sum(d.size) OVER (PARTITION BY d.source, d.h) AS peers
      FROM d JOIN u ON d.source IS NOT DISTINCT FROM u.source),
m AS (SELECT *, max(CASE WHEN through - peers / 2 <= extra THEN h END) OVER (PARTITION BY source) AS last FROM c)
SELECT doc_id, size, n AS source_size, target,
       size * least(whole + CASE WHEN target >= whole * n + 1e-9 AND h <= last THEN 1 ELSE 0 END, 2)::BIGINT AS taken
FROM m
"""
