"""Row layouts shared by all modules.  Coordinates are whole millimetres in a planar frame; times are seconds."""

from pyspark.sql import types as T

_L, _D, _S, _I = T.LongType(), T.DoubleType(), T.StringType(), T.IntegerType()


def _struct(**fields) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in fields.items()])


POINT = _struct(x_mm=_L, y_mm=_L)
FIX = _struct(traj_id=_L, seq=_L, ts=T.TimestampType(), t_s=_D, x_mm=_L, y_mm=_L)
VERTEX = _struct(v=_L, x_mm=_L, y_mm=_L)
EDGE = _struct(edge_id=_L, v_from=_L, v_to=_L, len_m=_D, cell=_L, shape=T.ArrayType(POINT))
TRUTH = _struct(traj_id=_L, pos=_I, edge_id=_L)
CANDIDATE = _struct(traj_id=_L, seq=_L, edge_id=_L, offset_m=_D, dist_m=_D)
SCORE = _struct(traj_id=_L, len_true=_D, len_pred=_D, len_hit=_D, precision=_D, recall=_D, f1=_D, error_rate=_D, d_minus=_D, d_plus=_D, hmm_error=_D)
EVENT = _struct(event_id=_L, ts=T.TimestampType(), user_id=_L, event_type=_S, value=_D, props=_S)
