"""Sort keys: what rows are ordered by, for Catalyst and for the Arrow passes alike.

A key is a list of columns with direction and null placement.  Arrow passes compare one code for each row: an int64 for a
single number, date, time or boolean, and else bytes that compare like the key.  Ties are broken by position, ascending in
either direction, so equal keys never count as out of order and every sort is stable.
"""

from __future__ import annotations

import struct
from collections.abc import Iterable
from dataclasses import dataclass
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

LOW, HIGH = np.iinfo(np.int64).min, np.iinfo(np.int64).max
FIXED = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DateType, T.TimestampType, T.TimestampNTZType, T.BooleanType, T.DayTimeIntervalType, T.YearMonthIntervalType)
FLOATS = (T.FloatType, T.DoubleType)


@dataclass(frozen=True)
class SortKey:
    """``columns`` as (name, ascending).  Nulls are smallest, as Spark's defaults have it: first ascending, last descending."""

    columns: tuple[tuple[str, bool], ...]

    @classmethod
    def of(cls, *names: str) -> SortKey:
        """Names; a leading '-' means descending."""
        return cls(tuple((n.removeprefix("-"), not n.startswith("-")) for n in names))

    @classmethod
    def all(cls, df: DataFrame) -> SortKey:
        """The whole schema, as set operations need it."""
        for f in df.schema.fields:
            if isinstance(f.dataType, (T.MapType, T.VariantType)):
                raise TypeError(f"column {f.name}: {f.dataType.simpleString()} has no order")
        return cls(tuple((c, True) for c in df.columns if not c.startswith("__")))

    @property
    def names(self) -> list[str]:
        return [n for n, _ in self.columns]

    def order(self) -> list[Column]:
        return [F.col(n).asc_nulls_first() if up else F.col(n).desc_nulls_last() for n, up in self.columns]

    def code_column(self, df: DataFrame) -> Column | None:
        """A native long that orders like the key, for a single fixed-size ascending or descending column; else None."""
        if len(self.columns) != 1:
            return None
        (name, up), kind = self.columns[0], df.schema[self.columns[0][0]].dataType
        if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
            code = F.col(name).cast("long")
        elif isinstance(kind, T.BooleanType):
            code = F.col(name).cast("int").cast("long")
        elif isinstance(kind, T.DateType):
            code = F.unix_date(name).cast("long")
        elif isinstance(kind, T.TimestampType):
            code = F.unix_micros(F.col(name))
        else:
            return None
        return F.coalesce(code if up else F.bitwise_not(code), F.lit(int(LOW) if up else int(HIGH)))


def float_codes(x: np.ndarray) -> np.ndarray:
    """int64 that order like Spark orders doubles: NaN greatest and equal to itself, both zeros equal."""
    x = np.where(np.isnan(x), np.nan, x + 0.0)
    bits = x.astype(np.float64).view(np.int64)
    return bits ^ ((bits >> 63) & np.int64(HIGH))


def _bytes(value, kind: pa.DataType) -> bytes:
    """Bytes that compare like the value; none is a prefix of another's continuation."""
    if pa.types.is_string(kind) or pa.types.is_large_string(kind) or pa.types.is_binary(kind) or pa.types.is_large_binary(kind):
        raw = value.encode("utf-8") if isinstance(value, str) else value
        return raw.replace(b"\0", b"\0\xff") + b"\0\0"
    if pa.types.is_floating(kind):
        return struct.pack(">Q", int(float_codes(np.array([value], float))[0]) + (1 << 63))
    if pa.types.is_list(kind) or pa.types.is_large_list(kind):
        return b"".join(_one(v, kind.value_type, True) for v in value) + b"\0"
    if pa.types.is_struct(kind):
        return b"".join(_one(value[f.name], f.type, True) for f in kind)
    if pa.types.is_decimal(kind):
        return struct.pack(">QQ", *divmod(int(Decimal(value).scaleb(kind.scale)) + (1 << 127), 1 << 64))
    return struct.pack(">Q", int(value) + (1 << 63))


def _one(value, kind: pa.DataType, up: bool) -> bytes:
    raw = b"\1" if value is None else b"\2" + _bytes(value, kind)
    return raw if up else bytes(255 - b for b in raw)


def _plain(column: pa.Array) -> pa.Array:
    """Dates and times as numbers, everything else as it is."""
    kind = column.type
    if pa.types.is_timestamp(kind) or pa.types.is_duration(kind) or pa.types.is_date64(kind) or pa.types.is_time64(kind):
        return column.view(pa.int64()) if kind.bit_width == 64 else column.cast(pa.int64())
    if pa.types.is_date32(kind):
        return column.view(pa.int32())
    return column


def codes(columns: list[pa.Array], ascending: list[bool]) -> np.ndarray:
    """One comparable code for each row: int64 if there is a single number-like column, else bytes objects."""
    if len(columns) == 1:
        column, up = _plain(columns[0]), ascending[0]
        kind = column.type
        if pa.types.is_integer(kind) or pa.types.is_boolean(kind) or pa.types.is_floating(kind):
            null = np.asarray(column.is_null())
            if pa.types.is_floating(kind):
                out = float_codes(np.asarray(column.fill_null(0.0).to_numpy(zero_copy_only=False), np.float64))
            else:
                out = column.fill_null(False if pa.types.is_boolean(kind) else 0).to_numpy(zero_copy_only=False).astype(np.int64)
                if null.any() and (out[~null] == LOW).any():
                    raise ValueError("the smallest long can't be told from null; cast the key to decimal")
            out = np.where(null, LOW, out)
            return out if up else ~out
    plain = [_plain(c) for c in columns]
    rows = zip(*(c.to_pylist() for c in plain), strict=True)
    out = np.empty(len(columns[0]), object)
    out[:] = [b"".join(_one(v, c.type, up) for v, c, up in zip(row, plain, ascending, strict=True)) for row in rows]
    return out


def dense_codes(parts: Iterable[list[pa.Array]], ascending: list[bool], rows: int) -> np.ndarray:
    """Whole numbers that order like ``codes`` of all parts together, which have so many rows; texts by their dictionary.  In
    int32 if they fit."""
    plain, texts, out, n, least = [], [], np.empty(rows, np.int32), 0, np.iinfo(np.int32)
    for columns in parts:
        kind = columns[0].type
        if len(columns) == 1 and (pa.types.is_string(kind) or pa.types.is_large_string(kind) or pa.types.is_binary(kind) or pa.types.is_large_binary(kind)):
            texts.append(columns[0].dictionary_encode())
        else:
            code = codes(columns, ascending)
            if code.dtype == object:
                plain.append(code)
            elif len(code):
                if out.dtype == np.int32 and (code.min() < least.min or code.max() > least.max):
                    out = out.astype(np.int64)
                out[n : n + len(code)] = code
                n += len(code)
    if texts:
        found = pa.chunked_array(texts).unify_dictionaries().combine_chunks()
        found = found.chunk(0) if isinstance(found, pa.ChunkedArray) else found
        words = len(found.dictionary)
        rank = np.empty(words + 1, np.int32)
        rank[np.argsort(codes([found.dictionary], ascending), kind="stable")] = np.arange(words)
        rank[words] = -1 if ascending[0] else words  # nulls are smallest, so last in descending order
        return rank[found.indices.fill_null(words).to_numpy(zero_copy_only=False)]
    if plain:
        return np.unique(np.concatenate(plain), return_inverse=True)[1].astype(np.int32)
    if out.dtype == np.int64 and n and int(out.max()) - int(out.min()) < 1 << 31:
        out -= out.min()
        return out.astype(np.int32)
    return out
