"""Column expressions: bytes of values, cost of moving join inputs, the node of a key."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

FIXED = {T.LongType: 8, T.DoubleType: 8, T.TimestampType: 8, T.TimestampNTZType: 8, T.IntegerType: 4, T.FloatType: 4, T.DateType: 4, T.ShortType: 2, T.ByteType: 1, T.BooleanType: 1}


def width(df: DataFrame, column: str) -> Column:
    """Bytes of a value: fixed by its type, or what a string or an array holds; 0 for null."""
    kind = df.schema[column].dataType
    if isinstance(kind, T.ArrayType):
        return F.coalesce(F.size(column) * FIXED.get(type(kind.elementType), 8), F.lit(0)).cast("long")
    if isinstance(kind, T.DecimalType):
        return F.lit(8 if kind.precision <= 18 else 16).cast("long")
    if type(kind) in FIXED:
        return F.lit(FIXED[type(kind)]).cast("long")
    return F.coalesce(F.octet_length(F.col(column).cast("string")), F.lit(0)).cast("long")


def move_cost(b1: Column, b2: Column, nodes: int, broadcast_limit: int | None = None) -> Column:
    """Bytes moved by the cheaper of hashing both inputs anew and sending the smaller to all nodes.

    broadcast_limit: a smaller input beyond it can't be sent to all nodes."""
    both, small = b1 + b2, F.least(b1, b2)
    sent = small * F.lit(nodes)
    return F.least(both, sent) if broadcast_limit is None else F.when(small > broadcast_limit, both).otherwise(F.least(both, sent))


WEIGHTS: dict[str, Callable[[Column, Column, int], Column]] = {
    "move_cost": move_cost,
    "sum_bytes": lambda b1, b2, nodes: b1 + b2,
    "runs": lambda b1, b2, nodes: F.lit(1),
}


def register_weight(name: str, weight: Callable[[Column, Column, int], Column]) -> None:
    WEIGHTS[name] = weight


def node_of(column: Column, nodes: int) -> Column:
    """The node of a hashed key, the same in Spark and DuckDB; null keys go to the node of ''."""
    text = F.coalesce(column.cast("string"), F.lit(""))
    return F.pmod(F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long"), F.lit(nodes)).cast("int")
