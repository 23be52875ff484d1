"""Structured Streaming of site moves: reports -> latest per object -> upkeep in foreachBatch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from distsky.functions.hull import convex_hull
from distsky.operators import index_search, moving
from distsky.sources.storage import cut


def windows(reports: DataFrame, kind: str = "tumbling", watermark: str = "10 minutes") -> DataFrame:
    """Reports and objects per event-time window: tumbling (1 hour), sliding (1 hour every 15 minutes) or session (2 hours
    without a report of the user).  Works on a stream (late rows beyond the watermark are dropped) and on a table."""
    rows = reports.withWatermark("ts", watermark) if reports.isStreaming else reports
    if kind == "session":
        found = rows.groupBy(F.session_window("ts", "2 hours").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("reports"))
        return found.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "reports")
    w = F.window("ts", "1 hour") if kind == "tumbling" else F.window("ts", "1 hour", "15 minutes")
    return rows.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("reports"), F.sum("x").alias("sum_x")).select(F.col("w.start").alias("start"), "reports", "sum_x")


MOVES = "user_id long, ts timestamp, id long, x long, y long, late long"
_LAST = "ts timestamp, id long"


def latest_moves(reports: DataFrame, watermark: str = "10 minutes") -> DataFrame:
    """Keyed state per object: of each micro-batch the newest report of an object, if it is newer than the last one that
    went on, with the number of reports that came too late.  The state lives in the stream's checkpoint, so it
    survives a lost driver."""

    def newest(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get if state.exists else None
        best, late = None, 0
        for part in parts:
            for row in part.itertuples(index=False):
                mark = (row.ts, row.id)
                if last is not None and mark <= (pd.Timestamp(last[0]), last[1]):
                    late += 1
                elif best is None or mark > (best.ts, best.id):
                    best = row
        if best is not None:
            state.update((best.ts.to_pydatetime(), int(best.id)))
            yield pd.DataFrame([{"user_id": key[0], "ts": best.ts, "id": best.id, "x": best.x, "y": best.y, "late": late}])

    rows = reports.select("user_id", "ts", "id", "x", "y").withWatermark("ts", watermark)
    return rows.groupBy("user_id").applyInPandasWithState(newest, MOVES, _LAST, "append", GroupStateTimeout.NoTimeout)


def newest(reports: DataFrame, *by: Column) -> DataFrame:
    """The newest report of each object, and of each value of ``by``."""
    return reports.groupBy(*by, "user_id").agg(F.max(F.struct("ts", "id", "x", "y")).alias("r"))


class Upkeep:
    """The consumer of micro-batches.  It holds the sites (few), the answer of the last version and the counts of
    actions.  With ``path`` every published batch leaves its number, version, sites and answer there, from where a new
    consumer goes on after a loss of the driver; a batch that was already published is skipped."""

    def __init__(self, points: DataFrame, group: list[int], publish: Callable[[int, DataFrame, DataFrame], None] | None = None, path: str | None = None):
        self.points, self.group, self.publish, self.path = points, group, publish, path
        self.last: dict[int, tuple] = {}
        self.state: moving.State | None = None
        self.places: moving.Places | None = None  # made with the first move
        self.actions: dict[str, int] = {}
        self.late = 0
        self.done = -1
        if path is not None:
            self._recover()

    def _recover(self) -> None:
        spark = self.points.sparkSession
        where = spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/log")
        if not where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(where):
            return
        row = spark.read.schema(_LOG).parquet(f"{self.path}/log").orderBy(F.desc("batch")).first()
        if row is None:
            return
        self.done, self.late = row.batch, row.late
        self.actions = {a.action: a.n for a in row.actions}
        self.last = {r.qid: (r.ts, r.id) for r in row.sites}
        if row.sites:
            answer = spark.read.schema(self.points.schema).parquet(f"{self.path}/answers/version={row.version}")
            self.state = moving.State({r.qid: (r.x, r.y) for r in row.sites}, answer, row.version)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.done:
            return
        self.take(newest(batch.where(F.col("user_id").isin(self.group))).collect(), batch_id)  # one row for each site

    def take(self, rows: list[Row], batch_id: int) -> None:
        """A batch by its newest report of each object (rows of :func:`newest`)."""
        if batch_id <= self.done:
            return
        moves = {}
        for row in rows:
            if row.user_id in self.last and (row.r.ts, row.r.id) <= self.last[row.user_id]:
                self.late += 1
                continue
            self.last[row.user_id] = (row.r.ts, row.r.id)
            moves[row.user_id] = (row.r.x, row.r.y)
        if moves:
            self._apply(moves)
        self.done = batch_id
        if self.path is not None:
            self._leave()

    def _leave(self) -> None:
        """The answer first, then the row that names it: a batch without that row is done again."""
        spark, state = self.points.sparkSession, self.state
        if state is not None:
            state.result.select(*self.points.columns).write.mode("overwrite").parquet(f"{self.path}/answers/version={state.version}")
        sites = [(q, *self.last[q], *state.sites[q]) for q in state.sites] if state else []
        row = (self.done, state.version if state else 0, self.late, list(self.actions.items()), sites)
        spark.createDataFrame([row], _LOG).coalesce(1).write.mode("append").parquet(f"{self.path}/log")

    def _apply(self, moves: dict[int, tuple[int, int]]) -> None:
        before = self.state
        log: dict = {}
        self.places = self.places or moving.Places(self.points)
        if before is None or set(moves) - set(before.sites):
            sites, version = (before.sites if before else {}) | moves, before.version + 1 if before else 1
            known = self.places.answer(convex_hull(list(sites.values())))
            found = cut(index_search.search(self.points, list(sites.values())), "version") if known is None else self.places.rows(known)
            self.state = moving.State(sites, found, version, places=known)
            log["action"] = "REBUILD" if before else "START"
        else:
            self.state = moving.update(before, moves, self.points, log=log, places=self.places)
            if log["action"] == "REBUILD" and self.state.places is None:
                self.state.result = cut(self.state.result, "version")
        self.actions[log["action"]] = self.actions.get(log["action"], 0) + 1
        if self.publish:
            empty = self.state.result.limit(0)
            self.publish(self.state.version, self.state.result, moving.delta(before.result if before else empty, self.state.result, self.state.version))


_LOG = "batch long, version long, late long, actions array<struct<action: string, n: long>>, sites array<struct<qid: long, ts: timestamp, id: long, x: long, y: long>>"


def run(reports: DataFrame, upkeep: Upkeep, checkpoint: str, watermark: str = "10 minutes", keyed: bool = False) -> StreamingQuery:
    """Start the stream over what is available; late reports are dropped by the consumer's per-object time or, ``keyed``,
    by state in the stream's checkpoint."""
    rows = latest_moves(reports, watermark) if keyed else reports.withWatermark("ts", watermark)
    return rows.writeStream.foreachBatch(upkeep).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def latest_positions(reports: DataFrame) -> DataFrame:
    """Latest position per object as a stateful aggregation (for update or complete mode sinks)."""
    return reports.groupBy("user_id").agg(F.max(F.struct("ts", "id", "x", "y")).alias("r")).select("user_id", "r.ts", "r.x", "r.y")
