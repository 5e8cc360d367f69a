"""SQL surface: views of the fixtures, weights as SQL functions, and thinning as a table function.

    SELECT * FROM thin_trace('sliding', 80, 16, 'area', TABLE(fixes) PARTITION BY traj_id)
    SELECT w_area(ax, ay, bx, by, cx, cy) FROM ...
"""

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import BooleanType

from tracekit.functions import weights as W
from tracekit.operators import kernels as K
from tracekit.sources import fixtures

_SIX = "ax BIGINT, ay BIGINT, bx BIGINT, by BIGINT, cx BIGINT, cy BIGINT"
_S1 = "(sqrt(cast(bx - ax as double) * cast(bx - ax as double) + cast(by - ay as double) * cast(by - ay as double)) / 1000D)"
_S2 = "(sqrt(cast(cx - bx as double) * cast(cx - bx as double) + cast(cy - by as double) * cast(cy - by as double)) / 1000D)"
_BASE = "(sqrt(cast(cx - ax as double) * cast(cx - ax as double) + cast(cy - ay as double) * cast(cy - ay as double)) / 1000D)"
_TWICE = "abs((bx - ax) * (cy - ay) - (by - ay) * (cx - ax))"
_TURN = "abs(atan2(cast((bx - ax) * (cy - by) - (by - ay) * (cx - bx) as double), cast((bx - ax) * (cx - bx) + (by - ay) * (cy - by) as double)))"
SQL_WEIGHTS = {
    "w_angular": f"{_S1} * {_S2} * {_TURN} * {_TURN} * {_TURN}",
    "w_area": f"{_TWICE} / 2D",
    "w_norm_linear": f"case when {_S1} + {_S2} > 0 then {_S1} * {_S2} * {_TURN} / ({_S1} + {_S2}) else 0D end",
    "w_height": f"case when {_BASE} > 0 then {_TWICE} / ({_BASE} * 1e6D) else {_S1} end",
    "w_length_biased": f"case when {_S1} + {_S2} > 0 then {_S1} * {_S2} / ({_S1} + {_S2}) else 0D end",
}


@udtf(returnType="traj_id bigint, seq bigint, x_mm bigint, y_mm bigint")
class ThinTrace:
    """Method, percent (or metres), window and weight, then the table of traj_id, seq, x_mm, y_mm."""

    def __init__(self):
        self.rows, self.how = [], None

    def eval(self, method: str, pct: int, window: int, weight: str, row):
        self.rows.append((row["traj_id"], row["seq"], row["x_mm"], row["y_mm"]))
        self.how = (method, pct, window, weight)

    def terminate(self):
        if not self.rows:
            return
        self.rows.sort(key=lambda r: r[1])
        x, y = [r[2] for r in self.rows], [r[3] for r in self.rows]
        method, pct, window, weight = self.how
        if method == "sliding":
            kept = K.sliding(x, y, pct, window, weight)[0]
        elif method == "incremental":
            kept = K.incremental(x, y, pct, weight)[0]
        elif method == "spatial":
            kept = K.spatial(x, y, pct)
        else:
            kept = K.global_(x, y, pct, weight, topology=method.removeprefix("global_"))[0]
        for i in kept:
            yield self.rows[i]


@pandas_udf(BooleanType())
def seg_cross(ax: pd.Series, ay: pd.Series, bx: pd.Series, by: pd.Series, cx: pd.Series, cy: pd.Series, dx: pd.Series, dy: pd.Series) -> pd.Series:
    return pd.Series([K.crosses(*map(int, p)) for p in zip(ax, ay, bx, by, cx, cy, dx, dy)], dtype="boolean")


def register(spark: SparkSession, sf_dir: str | None = None, sigma_m: float = 20) -> None:
    for name, body in SQL_WEIGHTS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({_SIX}) RETURNS DOUBLE RETURN {body}")
    spark.udtf.register("thin_trace", ThinTrace)
    spark.udf.register("seg_cross", seg_cross)
    if sf_dir:
        for name, df in (("fixes", fixtures.noisy(spark, sf_dir, sigma_m)), ("edges", fixtures.edges(spark, sf_dir)), ("truth", fixtures.truth(spark, sf_dir)), ("vertices", fixtures.vertices(spark, sf_dir))):
            df.createOrReplaceTempView(name)


assert {n.removeprefix("w_") for n in SQL_WEIGHTS} == set(W.names())
