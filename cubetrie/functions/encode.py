"""Order-preserving codes of column values, as plain Catalyst expressions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubetrie.spec import CubeSpec

_BIAS, _FRACTION = 1023, 52
_INF_CODE = 0x7FF << _FRACTION
#: Double dimensions beyond so many are encoded in Arrow calls: their expressions make
#: more code than the JVM compiles.
MOST_EXPRESSIONS = 2


def _power(e: Column) -> Column:
    return F.pow(F.lit(2.0), e.cast("double"))


def _exponent(a: Column) -> Column:
    """floor(log2) of a normal positive double, within one of it."""
    return F.greatest(F.least(F.floor(F.log2(a)).cast("int"), F.lit(1023)), F.lit(-1022))


def _corrected(a: Column, guess: Column) -> Column:
    return F.when(_power(guess) > a, guess - 1).when((guess < 1023) & (_power(guess + 1) <= a), guess + 1).otherwise(guess)


def _magnitude(x: Column, a: Column, e: Column) -> Column:
    """Bits of abs(x), given a (abs(x), or 1.0 where x is no normal number) and e."""
    # scaling in two steps keeps every factor a normal number
    up = F.floor((F.lit(_FRACTION) - e) / 2).cast("int")
    scaled = (a * _power(up) * _power(F.lit(_FRACTION) - e - up)).cast("long")
    code = (e + _BIAS - 1).cast("long") * F.lit(1 << _FRACTION) + scaled
    tiny = (F.abs(x) * F.lit(2.0**537) * F.lit(2.0**537)).cast("long")
    return (
        F.when(F.isnan(x), F.lit(_INF_CODE + (1 << 51)))
        .when(F.abs(x) == F.lit(float("inf")), F.lit(_INF_CODE))
        .when(F.abs(x) < F.lit(2.0**-1022), tiny)
        .otherwise(code)
    )


def _signed(x: Column, m: Column) -> Column:
    return F.when(x.isNull(), F.lit(None).cast("long")).when(~F.isnan(x) & (x < 0), F.bitwise_not(m)).otherwise(m)


def _normal(x: Column) -> Column:
    """abs(x) of normal numbers, 1.0 for all others."""
    a = F.abs(x)
    return F.when(~F.isnan(x) & (a < F.lit(float("inf"))) & (a >= F.lit(2.0**-1022)), a).otherwise(F.lit(1.0))


def encode_double(x) -> Column:
    """Sortable long of a double: the number's own 64 bits, those of negatives
    complemented by sign so that codes order as the values do; -0.0 counts as
    0.0, NaN is one value above all others.

    The bits come from exact arithmetic: the exponent by ``log2``, corrected by
    comparison with powers of two, and the fraction by an exact scaling. As one
    expression; :func:`encode` does the same in steps, which makes less code."""
    x = F.col(x) if isinstance(x, str) else x
    a = _normal(x)
    return _signed(x, _magnitude(x, a, _corrected(a, _exponent(a))))


def with_double_codes(df: DataFrame, codes: dict[str, str]) -> DataFrame:
    """``df`` plus a code column for each double column of ``codes`` (code: column)."""
    own = lambda c, tail: f"_{c}_{tail}"
    steps = (
        lambda c, x: (own(c, "a"), _normal(F.col(x).cast("double"))),
        lambda c, x: (own(c, "g"), _exponent(F.col(own(c, "a")))),
        lambda c, x: (own(c, "e"), _corrected(F.col(own(c, "a")), F.col(own(c, "g")))),
        lambda c, x: (own(c, "m"), _magnitude(F.col(x).cast("double"), F.col(own(c, "a")), F.col(own(c, "e")))),
        lambda c, x: (c, _signed(F.col(x).cast("double"), F.col(own(c, "m")))),
    )
    for step in steps:
        df = df.withColumns(dict(step(c, x) for c, x in codes.items()))
    return df.drop(*[own(c, t) for c in codes for t in "agem"])


def double_codes(x: np.ndarray) -> np.ndarray:
    """:func:`encode_double` of an array, from the numbers' own bits."""
    m = np.where(np.isnan(x), np.int64(_INF_CODE + (1 << 51)), x.view(np.int64) & np.int64((1 << 63) - 1))
    return np.where(x < 0, ~m, m)


def _double_code(x: str) -> Column:
    """:func:`encode_double` as a vectorised Arrow call."""

    @F.arrow_udf("long")
    def codes(v: pa.Array) -> pa.Array:
        return pa.array(double_codes(v.fill_null(0.0).to_numpy(zero_copy_only=False)), pa.int64(), mask=v.is_null().to_numpy(zero_copy_only=False))

    return codes(F.col(x).cast("double"))


def decode_double(code) -> Column:
    """Inverse of :func:`encode_double`."""
    c = F.col(code) if isinstance(code, str) else code
    m = F.when(c < 0, F.bitwise_not(c)).otherwise(c)
    e, f = F.shiftright(m, _FRACTION), m.bitwiseAND(F.lit((1 << _FRACTION) - 1))
    power = lambda p: F.pow(F.lit(2.0), p.cast("double"))
    scale = e - (_BIAS + _FRACTION)
    first = F.floor(scale / 2)
    normal = (f + F.lit(1 << _FRACTION)).cast("double") * power(first) * power(scale - first)
    tiny = f.cast("double") * F.lit(2.0**-537) * F.lit(2.0**-537)
    value = F.when(m > _INF_CODE, F.lit(float("nan"))).when(m == _INF_CODE, F.lit(float("inf"))).when(e == 0, tiny).otherwise(normal)
    return F.when(c < 0, -value).otherwise(value)


def encode_float(x) -> Column:
    """Sortable code of a float in 32 bits, as a long in 0 .. 2^32-1 with the top
    bit flipped, so that it orders as an unsigned number."""
    x = F.col(x) if isinstance(x, str) else x
    d = encode_double(x.cast("double"))
    m = F.when(d < 0, F.bitwise_not(d)).otherwise(d)
    e, f = F.shiftright(m, _FRACTION), m.bitwiseAND(F.lit((1 << _FRACTION) - 1))
    normal = (e - (_BIAS - 127)) * F.lit(1 << 23) + F.shiftright(f, 29)
    # below 2^-126 a float has a fixed exponent: its fraction is the number in steps of 2^-149
    tiny = (F.abs(x).cast("double") * F.lit(2.0**149)).cast("long")
    magnitude = F.when(m > _INF_CODE, F.lit(0x7FC00000)).when(m == _INF_CODE, F.lit(0x7F800000)).when(e < _BIAS - 126, tiny).otherwise(normal).cast("long")
    return F.when(d < 0, F.lit((1 << 31) - 1) - magnitude).otherwise(magnitude + F.lit(1 << 31))


def encode_column(df: DataFrame, name: str) -> Column:
    """Code of a column by its type: integers and decimals as they are (decimals
    unscaled), booleans 0/1, dates in days, timestamps in microseconds, doubles
    and floats through :func:`encode_double`, strings by their first eight bytes."""
    kind, c = dict(df.dtypes)[name], F.col(name)
    if kind in ("double", "float"):
        return encode_double(c.cast("double"))
    if kind == "boolean":
        return c.cast("int").cast("long")
    if kind == "date":
        return F.datediff(c, F.lit("1970-01-01").cast("date")).cast("long")
    if kind.startswith("timestamp"):
        return F.unix_micros(c.cast("timestamp"))
    if kind.startswith("decimal"):
        scale = int(kind.rstrip(")").split(",")[1])
        return (c * F.lit(10**scale)).cast("long")
    if kind in ("string", "binary"):
        raw = F.rpad(F.hex(F.substring(c.cast("binary"), 1, 7)), 14, "0")  # 56 bits: never negative
        return F.conv(raw, 16, 10).cast("long")
    return c.cast("long")


def encode(df: DataFrame, spec: CubeSpec, payload=()) -> DataFrame:
    """Entries: ``d0 .. dk-1`` (codes) and the payload columns."""
    if spec.null_policy == "drop":
        # on the columns, not on the codes: a filter on codes would be pushed below them and repeat their expressions
        df = df.dropna(subset=list(spec.dims))
    floats = {f"_f{i}": n for i, n in enumerate(spec.dims) if dict(df.dtypes)[n] in ("double", "float")}
    if len(floats) > MOST_EXPRESSIONS:
        df = df.withColumns({c: _double_code(n) for c, n in floats.items()})
    elif floats:
        df = with_double_codes(df, floats)
    cols = []
    for i, (name, width) in enumerate(zip(spec.dims, spec.widths)):
        code = F.col(f"_f{i}") if f"_f{i}" in floats else encode_column(df, name)
        if spec.align == "high" and width < spec.w:
            code = F.shiftleft(code, spec.w - width)
        cols.append(code.alias(f"d{i}"))
    out = df.select(*cols, *payload)
    if spec.null_policy == "drop":
        return out
    if spec.null_policy == "lowest":
        return out.fillna(0, subset=spec.codes)
    raise ValueError(f"null_policy {spec.null_policy!r}")


def ordinals(df: DataFrame, name: str) -> DataFrame:
    """(value, code): dense order numbers of a column's distinct values, for
    dimensions without a distance. Distinct values are few by assumption: they
    pass through one task."""
    from pyspark.sql import Window

    return df.select(F.col(name).alias("value")).where(F.col(name).isNotNull()).distinct().withColumn("code", (F.dense_rank().over(Window.orderBy("value")) - 1).cast("long"))


def shift(df: DataFrame, by: dict[str, float]) -> DataFrame:
    """Move coordinates away from an exponent border before encoding."""
    return df.withColumns({c: F.col(c) + F.lit(v) for c, v in by.items()})


def scale_int(df: DataFrame, by: dict[str, float]) -> DataFrame:
    """Whole numbers in place of fractions: ``round(x * factor)``."""
    return df.withColumns({c: F.round(F.col(c) * F.lit(float(v))).cast("long") for c, v in by.items()})
