"""SQL surface: pure SQL text for a skyline, and a table function for box-filtered inputs."""

from __future__ import annotations

import json

from pyspark.sql import SparkSession

from distsky.functions.hull import Point


def _d2(alias: str, s: Point) -> str:
    return f"(({alias}.x - {s[0]}) * ({alias}.x - {s[0]}) + ({alias}.y - {s[1]}) * ({alias}.y - {s[1]}))"


def skyline_sql(source: str, sites: list[Point], columns: str = "id, x, y", attrs: dict[str, str] | None = None, metric: str = "l2") -> str:
    """The definition: no other row is nowhere worse and somewhere better.  Spark plans it as an anti join."""
    def d(alias: str, s: Point) -> str:
        if metric == "l1":
            return f"(abs({alias}.x - {s[0]}) + abs({alias}.y - {s[1]}))"
        return _d2(alias, s)

    pairs = [(d("r", s), d("p", s)) for s in sites]
    pairs += [((f"r.{c}", f"p.{c}") if way == "min" else (f"-r.{c}", f"-p.{c}")) for c, way in (attrs or {}).items()]
    weak = " AND ".join(f"{a} <= {b}" for a, b in pairs)
    strict = " OR ".join(f"{a} < {b}" for a, b in pairs)
    return f"SELECT {columns} FROM {source} p WHERE NOT EXISTS (SELECT 1 FROM {source} r WHERE {weak} AND ({strict}))"


def static_sql(source: str, prefs: dict[str, str], columns: str, by: tuple[str, ...] = ()) -> str:
    pairs = [((f"r.{c}", f"p.{c}") if way == "min" else (f"-r.{c}", f"-p.{c}")) for c, way in prefs.items()]
    same = "".join(f"r.{c} = p.{c} AND " for c in by)
    return f"SELECT {columns} FROM {source} p WHERE NOT EXISTS (SELECT 1 FROM {source} r WHERE {same}{' AND '.join(f'{a} <= {b}' for a, b in pairs)} AND ({' OR '.join(f'{a} < {b}' for a, b in pairs)}))"


def register(spark: SparkSession) -> None:
    """``SELECT * FROM distance_skyline(TABLE(...) WITH SINGLE PARTITION, '[[x, y], ...]')`` for inputs cut by a box first."""
    from pyspark.sql.functions import udtf

    from distsky.sources.ship import ship

    ship(spark)

    @udtf(returnType="id bigint, x bigint, y bigint")
    class DistanceSkyline:
        def __init__(self) -> None:
            self.rows: list[tuple] = []
            self.sites: list = []

        def eval(self, row, sites: str):  # noqa: ANN001, ANN201
            self.sites = self.sites or json.loads(sites)
            self.rows.append((row["id"], row["x"], row["y"]))

        def terminate(self):  # noqa: ANN201
            import numpy as np

            from distsky.functions.hull import convex_hull
            from distsky.operators.merge import nondominated_mask

            if self.rows:
                xy = np.array([r[1:] for r in self.rows], np.int64)
                v = np.stack([(xy[:, 0] - s[0]) ** 2 + (xy[:, 1] - s[1]) ** 2 for s in convex_hull([tuple(s) for s in self.sites])], axis=1)
                for r, keep in zip(self.rows, nondominated_mask(v, v.shape[1])[0].tolist(), strict=True):
                    if keep:
                        yield r

    spark.udtf.register("distance_skyline", DistanceSkyline)
