"""Fixed schemas of the engine's tables."""

from pyspark.sql.types import ArrayType, BooleanType, DoubleType, IntegerType, LongType, StringType, StructField, StructType, TimestampType


def _table(**columns):
    return StructType([StructField(n, t) for n, t in columns.items()])


NODES = _table(graph_id=StringType(), node=LongType())
EDGES = _table(graph_id=StringType(), src=LongType(), dst=LongType(), weight=DoubleType())
ADJACENCY = _table(node=LongType(), block=IntegerType(), deg=LongType(), nbrs=ArrayType(LongType()), cum=ArrayType(DoubleType()))
OCCURRENCES = _table(event=StringType(), node=LongType(), first_ts=TimestampType())
RHO = _table(event=StringType(), m=LongType(), starts_used=LongType(), rho_lo=DoubleType(), rho_hi=DoubleType())
BACKGROUND = _table(m=LongType(), mean_lo=DoubleType(), mean_hi=DoubleType(), var_h=DoubleType(), var_rho=DoubleType(), mode=StringType(), pairs=LongType())
SCORES = _table(event=StringType(), m=LongType(), rho_lo=DoubleType(), rho_hi=DoubleType(), e_rho=DoubleType(), var_rho=DoubleType(), z_lo=DoubleType(), z_hi=DoubleType(), rank=LongType(), tied=BooleanType())
EVENT_STREAM = _table(event_id=LongType(), ts=TimestampType(), user_id=LongType(), event_type=StringType(), value=DoubleType(), props=StringType())
