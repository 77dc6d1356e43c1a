"""Byte-comparable keys: a sort specification becomes one binary column whose
unsigned byte order is the requested order.

Encoding per item: a tag byte places nulls (never complemented), then the value;
a descending item complements the value's bytes.  Variable-length values escape
00 as 00 FF and end with 00 00, so no part is a prefix of another.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

LONG_MIN = -(1 << 63)
DIGITS, COMPLEMENT = "0123456789ABCDEF", "FEDCBA9876543210"


@dataclass(frozen=True)
class Key:
    """One item of a sort specification."""

    column: str
    desc: bool = False
    nulls: str = "first"
    scale: int | None = None  # a double holding exact decimals of this scale, e.g. 2 for cents
    fold: bool = False  # case-insensitive strings

    def order(self) -> Column:
        c = F.lower(self.column) if self.fold else F.col(self.column)
        name = ("desc" if self.desc else "asc") + "_nulls_" + self.nulls
        return getattr(c, name)()


Spec = list[Key]


def spec(*items) -> Spec:
    """``spec("a", "-b", Key("c", nulls="last"))``"""
    return [k if isinstance(k, Key) else Key(k.lstrip("-"), k.startswith("-")) for k in items]


def stable(s: Spec, arrival: str) -> Spec:
    """Equal keys keep arrival order, and one heavy key value can span buckets."""
    return [*s, Key(arrival)]


def orders(s: Spec) -> list[Column]:
    return [k.order() for k in s]


def long_hex(c: Column) -> Column:
    """Sixteen hex digits that order like the signed long."""
    return F.lpad(F.hex(c.cast("long").bitwiseXOR(F.lit(LONG_MIN))), 16, "0")


def double_bits():
    """Vectorised: the order-preserving long of a double (NaN last, -0.0 = 0.0)."""

    @F.pandas_udf("long")
    def bits(v: pd.Series) -> pd.Series:
        x = v.to_numpy(dtype="float64", na_value=np.nan) + 0.0
        x = np.where(np.isnan(x), np.nan, x)
        raw = x.view(np.int64)
        return pd.Series(np.where(raw < 0, np.int64(LONG_MIN) - np.minimum(raw, -1), raw))

    return bits


def _bytes_hex(h: Column) -> Column:
    escaped = F.regexp_replace(h, r"\G((?:(?!00)..)*)00", "$100FF")
    return F.concat(F.when(F.instr(h, "00") > 0, escaped).otherwise(h), F.lit("0000"))


def value_hex(c: Column, kind: T.DataType, key: Key = Key(""), cap: int | None = None) -> Column:
    """``cap`` keeps the first characters of a text only: a coarser order that never contradicts the whole one."""
    if cap and isinstance(kind, (T.StringType, T.BinaryType)):
        c = F.substring(c, 1, cap)
    if key.scale is not None:
        return long_hex(F.round(c * 10 ** key.scale))
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.BooleanType)):
        return long_hex(c.cast("int") if isinstance(kind, T.BooleanType) else c)
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        return long_hex(double_bits()(c.cast("double")))
    if isinstance(kind, T.DecimalType) and kind.precision <= 18:
        return long_hex(c * F.lit(10 ** kind.scale))
    if isinstance(kind, T.DateType):
        return long_hex(F.unix_date(c))
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return long_hex(F.unix_micros(c.cast("timestamp")))
    if isinstance(kind, T.DayTimeIntervalType):
        return long_hex(F.unix_micros(F.timestamp_micros(F.lit(0)) + c))
    if isinstance(kind, T.StringType):
        return _bytes_hex(F.hex(F.encode(F.lower(c) if key.fold else c, "UTF-8")))
    if isinstance(kind, T.BinaryType):
        return _bytes_hex(F.hex(c))
    if isinstance(kind, T.ArrayType) and not isinstance(kind.elementType, (T.DoubleType, T.FloatType)):
        return F.concat(F.array_join(F.transform(c, lambda x: element_hex(x, kind.elementType, key)), ""), F.lit("00"))
    raise TypeError(f"no byte order for {kind.simpleString()}")


def item_hex(c: Column, kind: T.DataType, key: Key, cap: int | None = None) -> Column:
    here, gone = ("01", "00") if key.nulls == "first" else ("01", "02")
    body = value_hex(c, kind, key, cap)
    if key.desc:
        body = F.translate(body, DIGITS, COMPLEMENT)
    return F.when(c.isNull(), F.lit(gone)).otherwise(F.concat(F.lit(here), body))


def element_hex(x: Column, kind: T.DataType, key: Key) -> Column:
    """An array element: its tags stay above the array's end mark 00; nulls first."""
    return F.when(x.isNull(), F.lit("01")).otherwise(F.concat(F.lit("02"), value_hex(x, kind, key)))


def key_hex(df: DataFrame, s: Spec, cap: int | None = None) -> Column:
    """The conditioned key as hex digits.  A lone fixed-width key without nulls omits its tag.
    ``cap`` cuts a text in the last item, for borders that need no more of it."""
    fields = {f.name: f for f in df.schema.fields}
    if len(s) == 1 and not fields[s[0].column].nullable and not isinstance(fields[s[0].column].dataType, (T.StringType, T.BinaryType, T.ArrayType)):
        body = value_hex(F.col(s[0].column), fields[s[0].column].dataType, s[0])
        return F.translate(body, DIGITS, COMPLEMENT) if s[0].desc else body
    return F.concat(*[item_hex(F.col(k.column), fields[k.column].dataType, k, cap if k is s[-1] else None) for k in s])


def condition(df: DataFrame, s: Spec, out: str = "ckey") -> DataFrame:
    return df.withColumn(out, F.unhex(key_hex(df, s)))


def prefix(key: Column | str, nbytes: int) -> Column:
    return F.substring(key, 1, nbytes)


def prefix_long(key: Column | str, nbytes: int = 7) -> Column:
    """The prefix as a non-negative long, comparable by value."""
    return F.conv(F.rpad(F.hex(prefix(key, nbytes)), 2 * nbytes, "0"), 16, 10).cast("long")


def prefix_quality(df: DataFrame, key: str, sizes: list[int]) -> DataFrame:
    """One row per prefix size: how well the first bytes tell keys apart."""
    distinct = df.groupBy(key).agg(F.count("*").alias("rows"))
    tall = distinct.select(key, "rows", F.explode(F.array(*[F.lit(s) for s in sizes])).alias("nbytes"))
    cells = tall.groupBy("nbytes", prefix(F.col(key), F.col("nbytes")).alias("p")).agg(F.count("*").alias("keys"), F.sum("rows").alias("rows"))
    return cells.groupBy(F.col("nbytes").cast("long").alias("nbytes")).agg(
        F.sum("keys").cast("long").alias("n_keys"), F.count("*").alias("n_prefixes"),
        F.sum(F.when(F.col("keys") > 1, F.col("rows")).otherwise(0)).cast("long").alias("tied_rows"), F.max("rows").cast("long").alias("max_tie"))


def pairs(df: DataFrame, s: Spec, nbytes: int = 8) -> DataFrame:
    """(prefix, file, row): the pair table; reads key columns only."""
    named = condition(df.select("*", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row")), s)
    return named.select(prefix("ckey", nbytes).alias("prefix"), "file", "row")


def codewords(df: DataFrame, column: str, run: str | None = None) -> DataFrame:
    """``df`` plus ``code``: dense order-preserving codes, over all rows or within each run.

    Codes of different runs do not compare.  The global dictionary is ranked
    through range buckets, so no single task orders it.
    """
    from pyspark.sql import Window

    from ..operators import positions

    if run:
        return df.withColumn("code", F.dense_rank().over(Window.partitionBy(run).orderBy(column)).cast("long"))
    words = positions.sort_with_position(df.select(column).distinct(), spec(column), position="code")
    return df.join(words, column)
