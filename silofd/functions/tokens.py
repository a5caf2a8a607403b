"""Canonical bytes of a value tuple: an injective, type-aware encoding built from SQL expressions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def _hex_of(c: Column, kind: T.DataType) -> Column:
    """Hexadecimal text that equals for equal values of one type and differs otherwise (under grouping equality)."""
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return F.lpad(F.hex(c.cast("long")), 16, "0")
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        d = c.cast("double")
        return F.hex(F.encode(F.when(F.isnan(d), F.lit("NaN")).when(d == 0, F.lit("0.0")).otherwise(d.cast("string")), "UTF-8"))
    if isinstance(kind, T.BinaryType):
        return F.hex(c)
    if isinstance(kind, T.BooleanType):
        return F.when(c, F.lit("01")).otherwise(F.lit("00"))
    if isinstance(kind, T.TimestampType):
        return F.lpad(F.hex(F.unix_micros(c)), 16, "0")
    if isinstance(kind, T.MapType):
        return _hex_of(F.array_sort(F.map_entries(c)), T.ArrayType(T.StructType([T.StructField("key", kind.keyType), T.StructField("value", kind.valueType)])))
    if isinstance(kind, T.ArrayType):
        return F.concat(F.lpad(F.hex(F.size(c).cast("long")), 16, "0"), F.array_join(F.transform(c, lambda x: _field(x, kind.elementType)), ""))
    if isinstance(kind, T.StructType):
        return F.concat(*[_field(c[f.name], f.dataType) for f in kind.fields])
    return F.hex(F.encode(c.cast("string"), "UTF-8"))


def _field(c: Column, kind: T.DataType) -> Column:
    body = _hex_of(c, kind)
    return F.when(c.isNull(), F.lit("00")).otherwise(F.concat(F.lit("01"), F.lpad(F.hex(F.length(body).cast("long")), 16, "0"), body))


def canonical(df: DataFrame, columns: Sequence[str], kept: Sequence[Column] | None = None) -> Column:
    """Binary: for each field (where ``kept`` holds, if given) a null flag, a length and its bytes."""
    fields = [_field(F.col(f"`{c}`"), df.schema[c].dataType) for c in columns]
    if kept is not None:
        fields = [F.when(k, f).otherwise(F.lit("")) for k, f in zip(kept, fields, strict=True)]
    return F.unhex(F.concat(*fields))


def nulls_apart(df: DataFrame, columns: Sequence[str], row_id: str) -> DataFrame:
    """NULL differs from NULL: each column becomes (value, row id where it is null)."""
    return df.withColumns({c: F.struct(F.col(f"`{c}`").alias("v"), F.when(F.col(f"`{c}`").isNull(), F.col(row_id)).alias("n")) for c in columns})
