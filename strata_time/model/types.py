"""Types of sequenced answers: each element type has an analog that also holds periods."""

from __future__ import annotations

from pyspark.sql.types import ArrayType, DataType, MapType, StructField, StructType, TimestampNTZType

from strata_time.functions.periods import B, E


def analog_type(plain: DataType) -> DataType:
    """The type with a period beside the fields of every structure, at every depth.

    A structure that already has a period keeps its own; other types are their own analogs.
    """
    if isinstance(plain, StructType):
        fields = [StructField(f.name, analog_type(f.dataType), f.nullable, f.metadata) for f in plain]
        stamps = [StructField(c, TimestampNTZType(), False) for c in (B, E) if c not in plain.names]
        return StructType(fields + stamps)
    if isinstance(plain, ArrayType):
        return ArrayType(analog_type(plain.elementType), plain.containsNull)
    if isinstance(plain, MapType):
        return MapType(plain.keyType, analog_type(plain.valueType), plain.valueContainsNull)
    return plain
