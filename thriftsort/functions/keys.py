"""Keys: uniform keys of 10 bytes as hex, their digits and prefixes, and an encoder that
turns any orderable columns into one binary key of the same order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Hex digits of a key (10 bytes), and the 15 of them that fit a positive BIGINT.
KEY_HEX, PREFIX_HEX = 20, 15


def uniform_key(rid: Column) -> Column:
    return F.substr(F.md5(rid.cast("string")), F.lit(1), F.lit(KEY_HEX))


def keyed(df: DataFrame, rid: str) -> DataFrame:
    """(rid, key): uniform keys as the benchmark's generator makes them."""
    return df.select(F.col(rid).cast("long").alias("rid"), uniform_key(F.col(rid)).alias("key"))


def from_hex(c: Column) -> Column:
    return F.conv(c, 16, 10).cast("long")


def digit(key: Column, i: int) -> Column:
    """Byte i of the key, 0 the most significant."""
    return from_hex(F.substr(key, F.lit(2 * i + 1), F.lit(2)))


def prefix_long(key: Column) -> Column:
    """The first 60 bits: a sort by it alone takes Spark's radix sort."""
    return from_hex(F.substr(key, F.lit(1), F.lit(PREFIX_HEX)))


def prefix24(key: Column) -> Column:
    return from_hex(F.substr(key, F.lit(1), F.lit(6)))


def first32(text: Column) -> Column:
    return from_hex(F.substr(F.md5(text), F.lit(1), F.lit(8)))


def cents(c: Column) -> Column:
    return F.round(c * 100).cast("long")


def double_order(x: Column) -> Column:
    """A BIGINT in the order of DOUBLE: -0 equals 0, NaN is last.

    The bits of a double by arithmetic that is exact (scaling by powers of two), so no Python worker is needed.
    """
    two = lambda e: F.pow(F.lit(2.0), e.cast("double"))
    size = F.abs(x)
    plain = F.when((size == 0) | F.isnan(size) | (size == float("inf")), 1.0).otherwise(size)
    near = F.floor(F.log2(plain))  # off by one at most, next to powers of two
    exponent = near + F.when(plain >= two(near + 1), 1).when(plain < two(near), -1).otherwise(0)
    exponent = F.greatest(exponent, F.lit(-1022).cast("long"))  # below it all share one scale
    bits = (exponent + 1022) * (1 << 52) + (plain / two(exponent) * float(1 << 52)).cast("long")
    bits = F.when(F.isnan(size), 0x7FF8 << 48).when(size == float("inf"), 0x7FF0 << 48).when(size == 0, 0).otherwise(bits)
    return F.when(x < 0, -bits).otherwise(bits)


def _hex_long(c: Column) -> Column:
    return F.lpad(F.hex(c.cast("long").bitwiseXOR(F.lit(-(1 << 63)))), 16, "0")


def _reversed(body: Column) -> Column:
    return F.translate(body, "0123456789ABCDEF", "FEDCBA9876543210")


def _clock_micros(days: Column, hours: Column, minutes: Column, seconds: Column) -> Column:
    whole = days.cast("long") * 86400 + hours.cast("long") * 3600 + minutes.cast("long") * 60
    return whole * 1000000 + (seconds * 1000000).cast("long")


def _part(field: str, c: Column) -> Column:
    return F.date_part(F.lit(field), c)


def _wide_decimal(c: Column, scale: int) -> Column:
    """Sign, then 40 digits of the unscaled value; those of a negative one are reversed.

    The sign is cut from the text, as abs() rounds to 34 digits.
    """
    digits = F.lpad(F.regexp_replace(F.format_number(c, scale), "[^0-9]", ""), 40, "0")
    return F.when(c < 0, F.concat(F.lit("00"), _reversed(digits))).otherwise(F.concat(F.lit("01"), digits))


def _body(c: Column, kind: T.DataType, name: str) -> Column:
    """Hex of a value that isn't null: in the order of its type, and no value's hex begins another's."""
    if isinstance(kind, T.BooleanType):
        return _hex_long(c.cast("int"))
    if isinstance(kind, T.IntegralType):
        return _hex_long(c)
    if isinstance(kind, T.DecimalType):
        return _hex_long((c * F.lit(10**kind.scale)).cast("long")) if kind.precision <= 18 else _wide_decimal(c, kind.scale)
    if isinstance(kind, T.FractionalType):
        return _hex_long(double_order(c.cast("double")))
    if isinstance(kind, T.TimestampType):
        return _hex_long(F.unix_micros(c))
    if isinstance(kind, T.TimestampNTZType):  # by its own clock: a zone's would repeat or skip hours
        return _hex_long(_clock_micros(F.unix_date(c.cast("date")), F.hour(c), F.minute(c), _part("SECOND", c)))
    if isinstance(kind, T.DateType):
        return _hex_long(F.unix_date(c))
    if isinstance(kind, T.DayTimeIntervalType):
        return _hex_long(_clock_micros(*(_part(f, c.cast("interval day to second")) for f in ("DAY", "HOUR", "MINUTE", "SECOND"))))
    if isinstance(kind, T.YearMonthIntervalType):
        c = c.cast("interval year to month")
        return _hex_long(_part("YEAR", c).cast("long") * 12 + _part("MONTH", c))
    if isinstance(kind, T.StringType) and getattr(kind, "collation", "UTF8_BINARY") == "UTF8_BINARY":
        return F.concat(F.hex(F.encode(F.replace(c, F.lit("\0"), F.lit("\0ÿ")), "utf-8")), F.lit("0000"))
    if isinstance(kind, T.BinaryType):
        return F.concat(F.regexp_replace(F.hex(c), "(..)", "01$1"), F.lit("00"))
    if isinstance(kind, T.ArrayType):  # a shorter one comes before those that it begins, null elements come first
        one = lambda x: F.when(x.isNull(), F.lit("01")).otherwise(F.concat(F.lit("02"), _body(x, kind.elementType, name)))
        return F.concat(F.array_join(F.transform(c, one), ""), F.lit("00"))
    if isinstance(kind, T.StructType):
        return F.concat(F.lit(""), *(_or_null(c.getField(f.name), _body(c.getField(f.name), f.dataType, f"{name}.{f.name}"), "00") for f in kind.fields))
    raise TypeError(f"{name}: {kind.simpleString()} has no order that a key can hold")


def _or_null(c: Column, body: Column, null: str) -> Column:
    return F.when(c.isNull(), F.lit(null)).otherwise(F.concat(F.lit("01"), body))


def encode_key(df: DataFrame, columns: list[str], descending: list[bool] | None = None, nulls_last: list[bool] | None = None) -> Column:
    """One BINARY whose byte order is the order of these columns, nulls placed as asked.

    All orderable types are taken, arrays and structs with nulls inside first, as Spark sorts them. Maps, calendar
    intervals and strings of another collation than UTF8_BINARY raise TypeError.
    """
    descending, nulls_last = descending or [False] * len(columns), nulls_last or [False] * len(columns)
    parts = []
    for name, down, last in zip(columns, descending, nulls_last, strict=True):
        body = _body(F.col(name), df.schema[name].dataType, name)
        parts.append(_or_null(F.col(name), _reversed(body) if down else body, "02" if last else "00"))
    return F.unhex(F.concat(*parts))
