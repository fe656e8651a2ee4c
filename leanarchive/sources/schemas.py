"""Fixed schemas of the engine's tables."""

from pyspark.sql import types as T


def _struct(*fields: tuple[str, T.DataType]) -> T.StructType:
    return T.StructType([T.StructField(n, t, True) for n, t in fields])


FETCH = _struct(
    ("site", T.IntegerType()), ("page", T.LongType()), ("snap", T.LongType()), ("crawl_ts", T.TimestampNTZType()), ("seq", T.IntegerType()), ("initiator_seq", T.IntegerType()),
    ("third_party", T.BooleanType()), ("host", T.StringType()), ("url", T.StringType()), ("ext", T.StringType()), ("hash", T.StringType()), ("len", T.LongType()),
)
RANGE = _struct(("url", T.StringType()), ("hash", T.StringType()), ("start", T.LongType()), ("end", T.LongType()))
EXEC_RANGE = T.StructType([*RANGE.fields, *_struct(("snap", T.LongType()), ("crawl_ts", T.TimestampNTZType()), ("phase", T.StringType()), ("registered", T.BooleanType())).fields])
RECORD = T.StructType([*RANGE.fields, *_struct(("snap", T.LongType()), ("crawl_ts", T.TimestampNTZType()), ("record_no", T.LongType())).fields])
ACCESS = _struct(("page", T.LongType()), ("handler", T.StringType()), ("tag", T.StringType()), ("has_action", T.BooleanType()), ("key", T.StringType()), ("mode", T.StringType()), ("in_branch", T.BooleanType()), ("api", T.StringType()))
EVENTS = _struct(("event_id", T.LongType()), ("ts", T.TimestampNTZType()), ("user_id", T.LongType()), ("event_type", T.StringType()), ("value", T.DoubleType()), ("props", T.StringType()))
