"""Schemas of the engine's own tables."""

from pyspark.sql import types as T

_l, _s, _i, _b = T.LongType(), T.StringType(), T.IntegerType(), T.BooleanType()


def _table(**columns: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in columns.items()])


VALUE_SETS = _table(part_id=_s, v=_l)
PREDICATE_LOG = _table(pred_id=_l, lo=_l, hi=_l, ts=T.TimestampNTZType())
POPULARITY = _table(lo=_l, hi=_l, cnt=_l, cum_before=_l)
GAPS = _table(part_id=_s, idx=_i, left_v=_l, right_v=_l, lo=_l, hi=_l, cost=_l)
SUBRANGES = _table(part_id=_s, sub_id=_i, lo=_l, hi=_l, n_values=_l, cost=_l)
DIRECTORY = _table(range_id=_i, lo=_l, hi=_l)
DIRECTORY_STATS = _table(range_id=_i, lo=_l, hi=_l, f_lo=_l, f_hi=_l, active=T.ArrayType(_l), present_pop=_l)
MERGE_TRACE = _table(step=_i, left_lo=_l, left_hi=_l, right_lo=_l, right_hi=_l, penalty=_l)
SIGNATURES = _table(part_id=_s, has_null=_b, words=T.ArrayType(_l), n_set=_i)
PRED_SIGNATURES = _table(pred_id=_l, words=T.ArrayType(_l))
PRUNE_PAIRS = _table(pred_id=_l, part_id=_s, keep=_b)
ZONE_MAP = _table(part_id=_s, lo=_l, hi=_l)


def ddl(schema: T.StructType) -> str:
    return ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in schema)
