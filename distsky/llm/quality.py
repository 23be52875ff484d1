"""Quality rules with adaptive thresholds from mergeable quantile sketches, all native.

Signals of a text are integers or ratios of integers.  For each language and source a quantile sketch of
every signal is built: counts in logarithmic buckets (relative error ``SKETCH_ERROR``; zero has a bucket
of its own).  Such sketches merge by adding counts, so one small aggregation with map-side combine
builds them, and a group with fewer than ``MIN_GROUP`` documents uses the merged sketch of its language, or of
all documents if that is small too.  Only documents that pass the base rule enter the sketches.  A document
fails a signal that lies further outside the quartiles of its group than ``FENCE`` interquartile ranges and
than the signal's constant ``SLACK``; where the spread is small or zero, the constant decides.  The thresholds
(one row for each language and source) are joined back to the documents, by broadcast after a check of their number.

Fences are deliberately far out, so documents that look like their group stay.

Edge cases: null and blank texts have no words and fail the base rule; null language or source forms a
group of its own; repeated rows count as often as they occur; equal values share a bucket, so ties do not depend on any
order, and a value on a fence stays; very long texts cost time linear in their words but for two sorts; other columns pass
through, clashing ones are replaced (names that begin with ``qr_`` are this module's own); an empty table gives an empty
result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from distsky.llm.shared import words_column, written

WINDOW = 5
MIN_WORDS = 10
REPEAT_PERCENT = 20
SKETCH_ERROR = 0.02
MIN_GROUP = 100
FENCE = 8
#: groups up to which their thresholds are broadcast (some 100 bytes each)
BROADCAST_GROUPS = 100_000
#: signal -> expression over the base columns; each is a double
SIGNALS = {
    "chars_per_word": "word_chars * 1.0D / greatest(n_words, 1)",
    "symbols_per_100_words": "n_symbols * 100.0D / greatest(n_words, 1)",
    "dup_lines_per_100_words": "n_dup_lines * 100.0D / greatest(n_words, 1)",
    "repeats_per_100_words": "n_repeat_words * 100.0D / greatest(n_words, 1)",
}
#: the least distance of an upper fence from the upper quartile, so that a group without spread keeps slight deviations
SLACK = {"chars_per_word": 2.0, "symbols_per_100_words": 25.0, "dup_lines_per_100_words": 5.0, "repeats_per_100_words": 10.0}
_LOG_GAMMA = math.log((1 + SKETCH_ERROR) / (1 - SKETCH_ERROR))


def repeated_words(words: Column, window: int = WINDOW) -> Column:
    """Number of words in windows found twice or more; linear but for two sorts, and short for texts without repeats."""
    windows = F.transform(F.sequence(F.lit(1), F.size(words) - (window - 1)), lambda i: F.xxhash64(F.slice(words, i, window)))
    return windows


def base_signals(df: DataFrame, text: str = "text") -> DataFrame:
    """``df`` with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed."""
    made = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]
    kept = [c for c in df.columns if c not in made]
    whole = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(whole, "\n"), lambda line: F.length(F.btrim(line, F.lit(" \t\x0b\f\r"))) > 0)
    one = df.select(*kept, words_column(F.col(text)).alias("qr_words"), lines.alias("qr_lines"), F.regexp_count(whole, F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"))
    two = one.select(
        *kept,
        "n_symbols",
        F.size("qr_words").cast("long").alias("n_words"),
        F.length(F.array_join("qr_words", "")).cast("long").alias("word_chars"),
        (F.size("qr_lines") - F.size(F.array_distinct("qr_lines"))).cast("long").alias("n_dup_lines"),
        F.when(F.size("qr_words") >= WINDOW, repeated_words(F.col("qr_words"))).otherwise(F.array().cast("array<bigint>")).alias("qr_windows"),
    )
    # only texts with a repeated window are sorted: (hash, place) pairs, then the places of those with an equal neighbour
    three = two.withColumn("qr_sorted", F.when(F.size(F.array_distinct("qr_windows")) < F.size("qr_windows"), F.sort_array(F.expr("transform(qr_windows, (h, i) -> struct(h, i))"))))
    places = F.expr("sort_array(transform(filter(qr_sorted, (x, k) -> (k > 0 and get(qr_sorted, k - 1).h = x.h) or (get(qr_sorted, k + 1).h <=> x.h)), x -> x.i))")
    four = three.withColumn("qr_places", places)
    covered = F.expr(f"aggregate(sequence(1, size(qr_places) - 1, 1), {WINDOW}L, (n, k) -> n + least({WINDOW}, get(qr_places, k) - get(qr_places, k - 1)))")
    out = four.withColumn("n_repeat_words", F.when(F.col("qr_places").isNull(), F.lit(0)).otherwise(covered).cast("long"))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > REPEAT_PERCENT * F.col("n_words"))
    return out.withColumn("base_failed", failed).select(*kept, *made)


def bucket(value: Column) -> Column:
    """Bucket of a sketch: zero and less -> -1000000, otherwise the logarithm in steps of the relative error."""
    return F.when(value <= 0, F.lit(-1_000_000)).otherwise(F.ceil(F.log(value) / F.lit(_LOG_GAMMA)).cast("int"))


def bucket_value(b: Column) -> Column:
    return F.when(b == -1_000_000, F.lit(0.0)).otherwise(F.exp((b - 0.5) * F.lit(_LOG_GAMMA)))


def sketches(signals: DataFrame, by: list[str]) -> DataFrame:
    """(by..., signal, bucket, n): the sketch of every signal of each group, one row for each full bucket."""
    named = F.explode(F.array(*[F.struct(F.lit(s).alias("signal"), bucket(F.expr(e)).alias("bucket")) for s, e in SIGNALS.items()]))
    return signals.select(*by, named.alias("s")).groupBy(*by, "s.signal", "s.bucket").agg(F.count(F.lit(1)).alias("n")).select(*by, "signal", "bucket", "n")


def merged(sketch: DataFrame, by: list[str]) -> DataFrame:
    return sketch.groupBy(*by, "signal", "bucket").agg(F.sum("n").alias("n"))


def quantiles(sketch: DataFrame, by: list[str], points: tuple[float, ...] = (0.25, 0.75)) -> DataFrame:
    """(by..., signal, total, q: array of the quantiles' bucket values).  A sketch is at most a few hundred buckets."""
    rows = sketch.groupBy(*by, "signal").agg(F.sort_array(F.collect_list(F.struct("bucket", "n"))).alias("b"), F.sum("n").alias("total"))
    running = F.expr("aggregate(b, struct(0L as seen, cast(array() as array<struct<bucket:int, upto:bigint>>) as list), (a, x) -> struct(a.seen + x.n as seen, array_append(a.list, struct(x.bucket as bucket, a.seen + x.n as upto)) as list), a -> a.list)")
    rows = rows.withColumn("b", running)
    q = [bucket_value(F.expr(f"filter(b, x -> x.upto >= greatest(1, ceil({p}D * total)))[0].bucket")) for p in points]
    return rows.select(*by, "signal", "total", F.array(*q).alias("q"))


def _named(value: Column) -> Column:
    """A key that is never null: null differs from every value."""
    return F.coalesce(F.concat(F.lit("="), value.cast("string")), F.lit(""))


def thresholds(signals: DataFrame, lang: str, source: str, min_group: int = MIN_GROUP) -> DataFrame:
    """(lang, source, one struct (low, high) for each signal) for every group that occurs; the keys are not null."""
    by = [lang, source]
    fine = sketches(signals, by)
    medium = merged(fine, [lang])
    coarse = merged(medium, [])
    f = quantiles(fine, by)
    m = quantiles(medium, [lang]).withColumnsRenamed({"total": "m_total", "q": "m_q"})
    c = quantiles(coarse, []).select("signal", F.col("q").alias("c_q"))
    q = f.join(m, [lang, "signal"]).join(F.broadcast(c), "signal")  # one row for each signal
    q = q.withColumn("q", F.when(F.col("total") >= min_group, F.col("q")).when(F.col("m_total") >= min_group, F.col("m_q")).otherwise(F.col("c_q")))
    slack = F.coalesce(*[F.when(F.col("signal") == s, F.lit(v)) for s, v in SLACK.items()])
    spread = F.greatest(F.lit(float(FENCE)) * (F.col("q")[1] - F.col("q")[0]), slack)
    fences = q.select(*by, "signal", (F.col("q")[0] - spread).alias("low"), (F.col("q")[1] + spread).alias("high"))
    ends = [F.max(F.when(F.col("signal") == s, F.col(e))).alias(f"qr_{e}_{s}") for s in SIGNALS for e in ("low", "high")]
    return fences.groupBy(*by).agg(*ends)


def apply_rules(df: DataFrame, text: str = "text", lang: str = "lang", source: str = "source", min_group: int = MIN_GROUP, keep_text: bool = True) -> DataFrame:
    """``df`` (without ``text``, if ``keep_text`` is false) with the base signals, base_failed and kept.

    The signals are computed once and written to the shared folder, from where sketches and filtering read them."""
    signals = base_signals(df, text).withColumn("qr_lang", _named(F.col(lang))).withColumn("qr_source", _named(F.col(source)))
    df = df if keep_text else df.drop(text)
    signals = written(signals if keep_text else signals.drop(text), "quality-signals")
    numbers = signals.where(~F.col("base_failed")).select("qr_lang", "qr_source", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    limits = written(thresholds(numbers, "qr_lang", "qr_source", min_group), "quality-limits")
    few = limits.count() <= BROADCAST_GROUPS
    joined = signals.join(F.broadcast(limits) if few else limits, ["qr_lang", "qr_source"], "left")
    inside = F.lit(True)
    for s, e in SIGNALS.items():
        inside = inside & F.expr(e).between(F.col(f"qr_low_{s}"), F.col(f"qr_high_{s}"))
    kept = ~F.col("base_failed") & F.coalesce(inside, F.lit(True))
    return joined.withColumn("kept", kept).select(*[c for c in df.columns if c in signals.columns and c != "kept"], *[c for c in signals.columns if c not in df.columns and not c.startswith("qr_")], "kept")


def oracle() -> str:
    """The whole query in DuckDB's SQL: base columns, sketches of log buckets, fences and the verdict."""
    cases = {name: e.replace("1.0D", "1.0::DOUBLE").replace("100.0D", "100.0::DOUBLE") for name, e in SIGNALS.items()}
    signals = " UNION ALL ".join(f"SELECT r, lang_key, source_key, '{name}' AS signal, ({e})::DOUBLE AS v, {SLACK[name]}::DOUBLE AS slack FROM base WHERE NOT base_failed" for name, e in cases.items())
    value = f"CASE WHEN bucket = -1000000 THEN 0.0::DOUBLE ELSE exp((bucket - 0.5) * {_LOG_GAMMA!r}::DOUBLE) END"

    def quartiles(by: str) -> str:
        keys = f"{by}, " if by else ""
        part = f"PARTITION BY {keys}signal"
        ends = ", ".join(f"min({value}) FILTER (WHERE upto >= greatest(1, ceil({p}::DOUBLE * total))) AS q{i}" for i, p in enumerate((0.25, 0.75)))
        return f"SELECT {keys}signal, any_value(total) AS total, {ends} FROM (SELECT {keys}signal, bucket, sum(n) OVER ({part} ORDER BY bucket) AS upto, sum(n) OVER ({part}) AS total FROM (SELECT {keys}signal, bucket, count(*) AS n FROM signals GROUP BY ALL)) GROUP BY {keys}signal"

    return rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce('=' || lang, '') AS lang_key, coalesce('=' || source, '') AS source_key, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT r, i, array_to_string(w[i:i + {WINDOW - 1}], ' ') AS g FROM (SELECT r, w, unnest(range(1, len(w) - {WINDOW - 2})) AS i FROM d)),
hits AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS n FROM win) WHERE n > 1),
rep AS (SELECT r, sum(least({WINDOW}, coalesce(after - i, {WINDOW}))) AS n FROM (SELECT r, i, lead(i) OVER (PARTITION BY r ORDER BY i) AS after FROM hits) GROUP BY r),
cols AS (SELECT d.r, doc_id, lang_key, source_key, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars, len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols,
    [x for x in string_split(t, chr(10)) if regexp_matches(x, '[^\x20\x09-\x0D]')] AS lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words FROM d LEFT JOIN rep ON d.r = rep.r),
base AS (SELECT r, doc_id, lang_key, source_key, n_words, word_chars, n_symbols, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, n_repeat_words, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {REPEAT_PERCENT} * n_words AS base_failed FROM cols),
signals AS (SELECT *, CASE WHEN v <= 0 THEN -1000000 ELSE ceil(ln(v) / {_LOG_GAMMA!r}::DOUBLE)::INTEGER END AS bucket FROM ({signals})),
fine AS ({quartiles('lang_key, source_key')}), medium AS ({quartiles('lang_key')}), coarse AS ({quartiles('')}),
picked AS (SELECT f.lang_key, f.source_key, f.signal, CASE WHEN f.total >= {MIN_GROUP} THEN f.q0 WHEN m.total >= {MIN_GROUP} THEN m.q0 ELSE c.q0 END AS q0, CASE WHEN f.total >= {MIN_GROUP} THEN f.q1 WHEN m.total >= {MIN_GROUP} THEN m.q1 ELSE c.q1 END AS q1
    FROM fine f JOIN medium m ON f.lang_key = m.lang_key AND f.signal = m.signal JOIN coarse c ON f.signal = c.signal),
out AS (SELECT s.r, bool_or(s.v < p.q0 - greatest({FENCE} * (p.q1 - p.q0), s.slack) OR s.v > p.q1 + greatest({FENCE} * (p.q1 - p.q0), s.slack)) AS far FROM signals s JOIN picked p ON s.lang_key = p.lang_key AND s.source_key = p.source_key AND s.signal = p.signal GROUP BY s.r)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND NOT coalesce(far, FALSE) AS kept FROM base LEFT JOIN out ON base.r = out.r
"""
