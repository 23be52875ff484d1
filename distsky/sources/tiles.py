"""Tiled point stores: Parquet clustered by a space-filling curve, with a two-level summary."""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from distsky.functions.geometry import Box


def z_key(x: Column, y: Column, extent: Box, bits: int = 16) -> Column:
    """Bits of both coordinates interleaved, by the usual spreading of masks."""

    def cell(v: Column, lo: float, hi: float) -> Column:
        return F.least(F.greatest(F.floor((v - F.lit(lo)) * F.lit((1 << bits) / (hi - lo or 1))), F.lit(0)), F.lit((1 << bits) - 1)).cast("long")

    def spread(v: Column) -> Column:
        for shift, mask in ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555)):
            v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask))
        return v

    return spread(cell(x, extent[0], extent[1])).bitwiseOR(F.shiftleft(spread(cell(y, extent[2], extent[3])), 1))


def extent_of(points: DataFrame) -> Box:
    r = points.agg(F.min("x").alias("a"), F.max("x").alias("b"), F.min("y").alias("c"), F.max("y").alias("d")).first()
    return (0.0, 0.0, 0.0, 0.0) if r.a is None else (float(r.a), float(r.b), float(r.c), float(r.d))


#: fine tiles whose summary the driver may hold (48 bytes each), and tiles that a scan may name as literals
SMALL_TILES, LITERAL_TILES = 200_000, 1_000


@dataclass
class Tiling:
    """A store under ``path``: column ``tile`` (a prefix of the curve key) and the summary of its tiles."""

    path: str
    summary: DataFrame
    levels: int
    known: pa.Table | None = None
    fine: int = -1

    def small(self) -> pa.Table | None:
        """The summary of the fine tiles on the driver, if there are at most ``SMALL_TILES``; gathered once."""
        if self.fine < 0:
            rows = self.summary.where("level = 1")
            self.fine = rows.count()
            if self.fine <= SMALL_TILES:
                self.known = rows.select("tile", "xlo", "xhi", "ylo", "yhi", "n").orderBy("tile").toArrow()
        return self.known

    def scan(self, spark: SparkSession, tiles: DataFrame | list[int] | None, box: Box | None) -> DataFrame:
        """Rows of some tiles inside a box.  The box reaches the scan as a range on stored, clustered coordinates and prunes
        row groups.  Tiles are a DataFrame with the column ``tile``, of any size, and a semi join; at most ``LITERAL_TILES``
        of them may be a list instead."""
        rows = spark.read.parquet(f"{self.path}/points")
        if box is not None:
            rows = rows.where(F.col("x").between(box[0], box[1]) & F.col("y").between(box[2], box[3]))
        if isinstance(tiles, list):
            if len(tiles) > LITERAL_TILES:
                tiles = spark.createDataFrame([(t,) for t in tiles], "tile long")
            else:
                return rows.where(F.col("tile").isin(tiles))
        return rows if tiles is None else rows.join(tiles.select("tile"), "tile", "left_semi")


    def in_box(self, box: Box) -> DataFrame:
        """Rows of the store inside a box; whole tiles outside of it are left out by the summary first."""
        near = self.summary.where("level = 1").where((F.col("xhi") >= box[0]) & (F.col("xlo") <= box[1]) & (F.col("yhi") >= box[2]) & (F.col("ylo") <= box[3]))
        return self.scan(self.summary.sparkSession, near, box).drop("tile", "zkey")


_STORES: dict[tuple, Tiling] = {}


def store_of(points: DataFrame, name: tuple, rows_per_tile: int = 2_000) -> Tiling:
    """The store of a table under a name (such as folder and view), built at its first use by an application."""
    from distsky.sources.storage import new_path

    key = (points.sparkSession.sparkContext.applicationId, *name, rows_per_tile)
    if key not in _STORES:
        _STORES[key] = write(points, new_path(points.sparkSession, "tiles"), rows_per_tile)
    return _STORES[key]


def write(points: DataFrame, path: str, rows_per_tile: int = 2_000, partitions: int | None = None) -> Tiling:
    """One range shuffle by the curve key; a tile is a prefix of the key, so dense places have more rows per tile."""
    spark = points.sparkSession
    extent = extent_of(points)
    count = points.count()
    levels = max(0, min(14, (max(1, count // rows_per_tile).bit_length() + 1) // 2))
    keyed = points.withColumn("zkey", z_key(F.col("x"), F.col("y"), extent))
    keyed = keyed.withColumn("tile", F.shiftright("zkey", 2 * (16 - levels)))
    parts = partitions or max(1, min(4096, count // 200_000 + 1))
    keyed.repartitionByRange(parts, "zkey").sortWithinPartitions("zkey").write.mode("overwrite").option("parquet.block.size", 1 << 20).parquet(f"{path}/points")
    summarise(spark.read.parquet(f"{path}/points"), levels).write.mode("overwrite").parquet(f"{path}/summary")
    return Tiling(path, spark.read.parquet(f"{path}/summary"), levels)


def summarise(rows: DataFrame, levels: int, coarse: int = 3) -> DataFrame:
    """(level, tile, xlo, xhi, ylo, yhi, n) for fine tiles and for the coarse ones above them, as a rollup of tile prefixes."""
    up = 2 * min(coarse, levels)
    ends = [F.min("x").alias("xlo"), F.max("x").alias("xhi"), F.min("y").alias("ylo"), F.max("y").alias("yhi"), F.count(F.lit(1)).alias("n")]
    rolled = rows.select(F.shiftright("tile", up).alias("top"), "tile", "x", "y").rollup("top", "tile").agg(*ends).where("top is not null")
    return rolled.select(F.when(F.col("tile").isNull(), 0).otherwise(1).alias("level"), F.coalesce("tile", "top").alias("tile"), "top", "xlo", "xhi", "ylo", "yhi", "n")


def overlap_join(boxes: DataFrame, points: DataFrame, side: float) -> DataFrame:
    """Pairs of a box (bid, xlo, xhi, ylo, yhi) and the points in it, through an equi-join on covered grid cells."""
    span = lambda lo, hi: F.sequence(F.floor(F.col(lo) / side), F.floor(F.col(hi) / side))
    cells = boxes.withColumn("cx", F.explode(span("xlo", "xhi"))).withColumn("cy", F.explode(span("ylo", "yhi")))
    keyed = points.withColumn("cx", F.floor(F.col("x") / side)).withColumn("cy", F.floor(F.col("y") / side))
    return keyed.join(cells, ["cx", "cy"]).where("x between xlo and xhi and y between ylo and yhi").drop("cx", "cy")
