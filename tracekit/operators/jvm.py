"""The kernels of TraceKernels.java, compiled by the Janino that Spark itself brings, as column functions.

They are twins of the Python kernels for the usual weight, without rows going through a Python worker.  Where the
session has no JVM of its own to compile in, :func:`ready` is false and callers take the Python kernels.
"""

from __future__ import annotations

import os
import pkgutil
import tempfile
import zipfile

from pyspark.sql import Column, DataFrame, SparkSession

from tracekit.operators import kernels as K

_METHODS = {"raw": (0, 0), "ss": (1, 0), "gs": (2, 2), "gs_no_new": (2, 1), "gs_strict": (2, 3), "gs_off": (2, 0), "is": (3, 0), "sws": (4, 0)}
_LOADED: dict = {}


def ready(spark: SparkSession) -> bool:
    return _loader(spark) is not None


def _loader(spark: SparkSession):
    """The class loader of the compiled kernels; executors get them as a jar.  Once per Spark application."""
    context = getattr(spark, "_sc", None)
    if context is None:
        return None
    if context.applicationId not in _LOADED:
        _LOADED.clear()
        _LOADED[context.applicationId] = _compiled(context)
    return _LOADED[context.applicationId]


def _compiled(context):
    try:
        compiler = context._jvm.org.codehaus.janino.SimpleCompiler()
        compiler.setParentClassLoader(context._jsc.getClass().getClassLoader())
        compiler.cook(pkgutil.get_data(__name__.rpartition(".")[0], "TraceKernels.java").decode())
        classes = dict(compiler.getBytecodes())
    except (TypeError, AttributeError):
        return None  # a Spark without Janino
    jar = os.path.join(tempfile.mkdtemp(prefix="tracekit-"), "tracekernels.jar")
    with zipfile.ZipFile(jar, "w") as out:
        for name, code in classes.items():
            out.writestr(name.replace(".", "/") + ".class", bytes(code))
    context._jsc.addJar(jar)
    return compiler.getClassLoader()


def _array(context, kind, values):
    """A Java array, of arrays where the values are lists."""
    values = list(values)
    deep = bool(values) and isinstance(values[0], (list, tuple))
    out = context._gateway.new_array(kind, len(values), *([len(values[0])] if deep else []))
    for i, v in enumerate(values):
        if deep:
            for j, w in enumerate(v):
                out[i][j] = w
        else:
            out[i] = v
    return out


def _function(spark: SparkSession, name: str, arguments: int, ddl: str, *args):
    """A column function that is an instance of one of the kernels' classes."""
    from pyspark.sql.classic.column import Column as Classic
    from pyspark.sql.classic.column import _to_seq

    context, jvm = spark._sc, spark._sc._jvm
    made = _loader(spark).loadClass(f"tracekit.TraceKernels${name}").getConstructors()[0].newInstance(_array(context, jvm.java.lang.Object, args))
    of = jvm.java.lang.Class.forName
    kinds = of(f"org.apache.spark.sql.api.java.UDF{arguments}"), of("org.apache.spark.sql.types.DataType")
    udf = of("org.apache.spark.sql.functions").getMethod("udf", _array(context, jvm.java.lang.Class, kinds))  # by its types, as py4j may take another
    f = udf.invoke(None, _array(context, jvm.java.lang.Object, [made, jvm.org.apache.spark.sql.types.DataType.fromDDL(ddl)]))
    return lambda *columns: Classic(f.apply(_to_seq(context, columns, lambda c: c._jc)))


def broadcast_network(edges: DataFrame):
    """The network's columns for every task of the JVM."""
    spark = edges.sparkSession
    rows = edges.selectExpr("edge_id", "v_from", "v_to", "shape[0].x_mm", "shape[0].y_mm", "shape[1].x_mm", "shape[1].y_mm", "cast(round(len_m * 1000) as bigint)", "len_m")._jdf.collect()
    kernels = _loader(spark).loadClass("tracekit.TraceKernels")
    columns = [m for m in kernels.getMethods() if m.getName() == "columns"][0].invoke(None, _array(spark._sc, spark._sc._jvm.java.lang.Object, [rows]))
    return spark._sc._jsc.broadcast(columns)


def _how(method: str, pct: float, rel: bool, window: int) -> list[int]:
    kind, topology = _METHODS[method]
    return [kind, topology, K._share(pct), window, int(rel and method not in ("raw", "ss"))]


def thin(spark: SparkSession, fixes: Column, method: str, pct: float, rel: bool = False, window: int = 16) -> Column:
    """Kept seq of an array of fixes (seq, t_s, x_mm, y_mm)."""
    return _function(spark, "Thin", 1, "array<bigint>", _array(spark._sc, spark._sc._jvm.long, _how(method, pct, rel, window)))(fixes)


def drive(spark: SparkSession, traj: Column, legs: Column, fpl: int, step: float, sigma: float, seed: str = "42") -> Column:
    """Noisy fixes (seq, t_s, x_mm, y_mm) of an array of legs (legno, ax, ay, bx, by)."""
    return _function(spark, "Drive", 2, "array<struct<seq: bigint, t_s: double, x_mm: bigint, y_mm: bigint>>", fpl, float(step), seed, float(sigma))(traj, legs)


def score(spark: SparkSession, traj: Column, legs: Column, held, fpl: int, settings: list[dict], seed: str = "42") -> Column:
    """Lengths in millimetres, as metrics.score sums them, of the truth and the path of an array of legs (legno, ax, ay, bx,
    by, edge) for each of settings (sigma, step, method, pct, rel, window, params), how many edges both have together (0:
    metrics.score has no row), and how many fixes come and stay; none where there is nothing of all."""
    return _settings(spark, "Score", "true_mm: bigint, pred_mm: bigint, hit_mm: bigint, edges: bigint, n_in: bigint, n_kept: bigint", held, fpl, settings, seed)(traj, legs)


def cost(spark: SparkSession, traj: Column, legs: Column, held, fpl: int, settings: list[dict], seed: str = "42") -> Column:
    """Fixes, candidates and moves, as matching.match_cost counts them, of an array of legs (legno, ax, ay, bx, by) for each
    of settings (see :func:`score`); none without fixes."""
    return _settings(spark, "Cost", "fixes: bigint, candidates: bigint, moves: bigint", held, fpl, settings, seed)(traj, legs)


def _match(params) -> list[float]:
    return [float(getattr(params, k)) for k in ("radius_m", "sigma_z", "beta", "detour", "slack_m")]


def _settings(spark: SparkSession, name: str, ddl: str, held, fpl: int, settings: list[dict], seed: str):
    context, jvm = spark._sc, spark._sc._jvm
    sigmas, steps = (sorted({float(s[k]) for s in settings}) for k in ("sigma", "step"))
    how = [[*_how(s["method"], s["pct"], s["rel"], s["window"]), sigmas.index(float(s["sigma"])), steps.index(float(s["step"]))] for s in settings]
    return _function(spark, name, 2, f"array<struct<setting: int, {ddl}>>", held, fpl, _array(context, jvm.double, steps), seed, _array(context, jvm.double, sigmas), _array(context, jvm.long, how), _array(context, jvm.double, [_match(s["params"]) for s in settings]))


def kept(spark: SparkSession, traj: Column, legs: Column, fpl: int, step: float, sigma: float, method: str, pct: float, rel: bool = True, window: int = 16, seed: str = "42") -> Column:
    """Packed coordinates of the noisy, thinned fixes of an array of legs (legno, ax, ay, bx, by), for :func:`recover`."""
    return _function(spark, "Kept", 2, "binary", fpl, float(step), seed, float(sigma), _array(spark._sc, spark._sc._jvm.long, _how(method, pct, rel, window)))(traj, legs)


def recover(spark: SparkSession, packed: Column, held, params) -> Column:
    """Edges in the order of the path that matching.recover finds for the fixes of :func:`kept`."""
    return _function(spark, "Recover", 1, "array<bigint>", held, _array(spark._sc, spark._sc._jvm.double, _match(params)))(packed)
