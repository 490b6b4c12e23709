"""How large a side is: rows and bytes, counted where an estimate says that counting is cheap."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: A side is broadcast only if it has at most so many rows and, as counted, bytes.
BROADCAST_ROWS, BROADCAST_BYTES = 2_000_000, 128 << 20
#: Sides that read so many times the bound are not counted and not broadcast.
WORTH_COUNTING = 64


@dataclass(frozen=True)
class Size:
    """rows and bytes; exact is false where they follow from what is read."""

    rows: int
    bytes: int
    exact: bool = True

    def small(self, rows: int = BROADCAST_ROWS, limit: int = BROADCAST_BYTES) -> bool:
        return self.exact and self.rows <= rows and self.bytes <= limit


def value_bytes(c: Column, kind: T.DataType) -> Column:
    """Bytes of one value: fixed widths by type, lengths of texts and binaries, elements of nested values."""
    if isinstance(kind, (T.StringType, T.BinaryType)):
        return F.coalesce(F.octet_length(c), F.lit(0)).cast("long") + 16
    if isinstance(kind, T.StructType):
        return sum((value_bytes(c[f.name], f.dataType) for f in kind.fields), F.lit(8).cast("long"))
    if isinstance(kind, T.ArrayType):
        if isinstance(kind.elementType, (T.NumericType, T.BooleanType, T.DateType, T.TimestampType, T.TimestampNTZType)):
            return F.greatest(F.size(c), F.lit(0)).cast("long") * 8 + 24
        return F.coalesce(F.aggregate(c, F.lit(24).cast("long"), lambda a, x: a + value_bytes(x, kind.elementType)), F.lit(24))
    if isinstance(kind, T.MapType):
        return value_bytes(F.map_keys(c), T.ArrayType(kind.keyType)) + value_bytes(F.map_values(c), T.ArrayType(kind.valueType))
    return F.lit(8).cast("long")


def scanned_bytes(df: DataFrame) -> int:
    """Bytes of what the plan reads, as its leaves say; leaves of unknown size count as nothing.

    The plan's own estimate is no help: joins multiply it and generators are left out.
    """
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(leaves.apply(i).stats().sizeInBytes()) for i in range(leaves.size())]
    return sum(x for x in sizes if x < 1 << 62)


def size_of(df: DataFrame, limit: int = BROADCAST_BYTES) -> Size:
    """Rows and bytes of a side by one aggregation, unless it reads far more than the bound.

    What is read never allows a broadcast; it only spares the count of sides that hardly fit one.
    """
    if (estimate := scanned_bytes(df)) > WORTH_COUNTING * limit:
        return Size(max(1, estimate // 32), estimate, exact=False)
    width = sum((value_bytes(F.col(f"`{f.name}`"), f.dataType) for f in df.schema.fields), F.lit(16).cast("long"))
    row = df.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(width), F.lit(0)).alias("b")).first()
    return Size(row["n"], row["b"])
