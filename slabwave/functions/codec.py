"""Fixed-point codes of single-precision values: sign and leading significand bits under one shared exponent."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class CodecSpec:
    """Values in (-2^n, 2^n) as sign and ``bits`` bits; bits 23 take three bytes, bits 15 two, bits 0 stands for no code.

    rounding: 'truncate' or 'nearest', below the 23 bits that the single-
    precision addition of 2^n has rounded to already. overflow: 'saturate',
    'wrap' (the stored bits alone) or 'error'.
    """

    bits: int = 23
    n: int = 2
    rounding: str = "truncate"
    overflow: str = "saturate"

    def __post_init__(self):
        if self.bits not in (0, 15, 23) or self.rounding not in ("truncate", "nearest") or self.overflow not in ("saturate", "wrap", "error"):
            raise ValueError(f"no such code: {self}")

    @classmethod
    def none(cls) -> CodecSpec:
        return cls(bits=0)

    @property
    def bytes(self) -> int:
        return {0: 4, 15: 2, 23: 3}[self.bits]

    @property
    def ratio(self) -> float:
        """Stored bytes over those of a single-precision value."""
        return self.bytes / 4


SCHEMES = {"none": CodecSpec.none(), "3-byte": CodecSpec(23), "2-byte": CodecSpec(15)}


def encode(v: Column, spec: CodecSpec) -> Column:
    """Code of a value as a long: built-in functions only, so it stays in generated code.

    Null gives null; NaN has no code and gives null, for which arrays raise an
    error. The sign of zero is kept.
    """
    base, scale, top = float(2.0**spec.n), float(2.0 ** (spec.bits - spec.n)), 1 << spec.bits
    shifted = F.abs(v.cast("float")) + F.lit(base).cast("float")
    part = (shifted.cast("double") - base) * scale
    sig = F.floor(part + 0.5 if spec.rounding == "nearest" and spec.bits < 23 else part)
    over = sig >= top
    if spec.overflow == "saturate":
        sig = F.least(sig, F.lit(top - 1))
    elif spec.overflow == "wrap":
        # the significand field of a sum of 2^(n+1) or more has moved by the excess of its exponent
        ratio = shifted.cast("double") / base
        near = F.floor(F.log2(ratio))  # rounded: held against exact powers
        up = F.when(F.pow(F.lit(2.0), near) > ratio, near - 1).when(F.pow(F.lit(2.0), near + 1) <= ratio, near + 1).otherwise(near)
        field = F.floor((shifted.cast("double") / (F.lit(base) * F.pow(F.lit(2.0), up)) - 1.0) * top)
        sig = F.when(over, field).otherwise(sig)
    else:
        sig = F.when(over, F.raise_error(F.concat(F.lit("out of the code's range: "), v.cast("string"))).cast("long")).otherwise(sig)
    minus = (v < 0) | ((v == 0) & (F.atan2(v.cast("double"), F.lit(-1.0)) < 0))  # the angle tells the sign of zero
    return F.when(F.isnan(v), None).otherwise(sig + F.when(minus, F.lit(top)).otherwise(F.lit(0))).cast("long")


def decode(code: Column, spec: CodecSpec) -> Column:
    """Single-precision value of a code."""
    top, quantum = 1 << spec.bits, float(2.0 ** (spec.n - spec.bits))
    size = code.bitwiseAND(F.lit(top - 1)).cast("double") * quantum
    return F.when(code >= top, -size).otherwise(size).cast("float")


def quantise(v: Column, spec: CodecSpec) -> Column:
    return decode(encode(v, spec), spec) if spec.bits else v.cast("float")


def in_range(v: Column, n: int) -> Column:
    return F.abs(v.cast("double")) < float(2.0**n)


def range_report(df: DataFrame, columns: list[str], n: int) -> DataFrame:
    """(name, rows, outside, biggest): one scan of the columns."""
    parts = [x for c in columns for x in (F.count(c).alias(f"{c}_rows"), F.count_if(~in_range(F.col(c), n)).alias(f"{c}_out"), F.max(F.abs(F.col(c).cast("double"))).alias(f"{c}_max"))]
    rows = F.array(*[F.struct(F.lit(c).alias("name"), F.col(f"{c}_rows").alias("rows"), F.col(f"{c}_out").alias("outside"), F.col(f"{c}_max").alias("biggest")) for c in columns])
    return df.agg(*parts).select(F.explode(rows).alias("r")).select("r.*")


def choose_exponent(df: DataFrame, col: str, by: list[str] | None = None) -> DataFrame:
    """(by..., biggest, n): the least n with every value inside (-2^n, 2^n), for all rows or each group.

    Held against exact powers of two, not a rounded logarithm. All zero: n is -126.
    """
    biggest = F.max(F.abs(F.col(col).cast("double"))).alias("biggest")
    out = df.groupBy(*by).agg(biggest) if by else df.agg(biggest)
    rough = F.ceil(F.log2(F.greatest("biggest", F.lit(2.0**-126)))).cast("int")
    low = rough - 1
    fits = lambda k: F.col("biggest") < F.pow(F.lit(2.0), k.cast("double"))
    return out.withColumn("n", F.when(F.col("biggest") == 0, -126).when(fits(low), low).when(fits(rough), rough).otherwise(rough + 1).cast("int"))


def error_bound(spec: CodecSpec) -> tuple[float, bool]:
    """(bound, attained at most): the largest error of one coding inside the range, and whether it can be reached."""
    whole = 2.0 ** (spec.n - 23)
    if spec.bits == 23:
        return whole / 2, True
    quantum = 2.0 ** (spec.n - spec.bits)
    return (quantum / 2 + whole / 2, True) if spec.rounding == "nearest" else (quantum + whole / 2, False)


def register_sql(spark: SparkSession) -> None:
    """SQL functions fx_encode(v, n, bits) and fx_decode(code, n, bits); their bodies are built-ins that the analyser inlines."""
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION fx_encode(v FLOAT, n INT, bits INT) RETURNS BIGINT
        RETURN least(CAST(floor((CAST(abs(v) + CAST(power(2e0, n) AS FLOAT) AS DOUBLE) - power(2e0, n)) * power(2e0, bits - n)) AS BIGINT),
                     shiftleft(1L, bits) - 1L) + CASE WHEN v < 0 THEN shiftleft(1L, bits) ELSE 0L END""")
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION fx_decode(code BIGINT, n INT, bits INT) RETURNS FLOAT
        RETURN CAST((code & (shiftleft(1L, bits) - 1L)) * power(2e0, n - bits) * CASE WHEN code >= shiftleft(1L, bits) THEN -1e0 ELSE 1e0 END AS FLOAT)""")


def encode_sql(v: str, spec: CodecSpec) -> str:
    """The code of a REAL expression in DuckDB's SQL; saturates."""
    base = f"CAST({2.0**spec.n!r} AS REAL)"
    half = " + 0.5e0" if spec.rounding == "nearest" and spec.bits < 23 else ""
    return f"(least(CAST(floor((CAST(abs(CAST({v} AS REAL)) + {base} AS DOUBLE) - {2.0**spec.n!r}e0) * {2.0 ** (spec.bits - spec.n)!r}e0{half}) AS BIGINT), {(1 << spec.bits) - 1}) + CASE WHEN {v} < 0 THEN {1 << spec.bits} ELSE 0 END)"


def decode_sql(code: str, spec: CodecSpec) -> str:
    q = repr(2.0 ** (spec.n - spec.bits))
    q = q if "e" in q else q + "e0"
    return f"CAST(CASE WHEN {code} >= {1 << spec.bits} THEN -1e0 ELSE 1e0 END * (CAST({code} AS BIGINT) & {(1 << spec.bits) - 1}) * {q} AS REAL)"


# ---- the same code over arrays


def encode_array(v: np.ndarray, spec: CodecSpec) -> np.ndarray:
    """Codes (uint32) of single-precision values; keeps the sign of zero; NaN has no code and is an error."""
    v = np.ascontiguousarray(v, np.float32)
    if np.isnan(v).any():
        raise ValueError("NaN has no code")
    shifted = np.abs(v) + np.float32(2.0**spec.n)
    top = np.uint32((1 << spec.bits) - 1)
    over = ~(shifted < np.float32(2.0 ** (spec.n + 1)))
    if spec.overflow == "error" and over.any():
        raise ValueError(f"out of the code's range: {v[over].flat[0]}")
    sig = shifted.view(np.uint32) & np.uint32((1 << 23) - 1)
    drop = 23 - spec.bits
    if drop and spec.rounding == "nearest":
        sig = sig + np.uint32(1 << (drop - 1))
        over = over | (sig >> np.uint32(23) > 0)
    sig = sig >> np.uint32(drop)
    if spec.overflow != "wrap":
        sig = np.where(over, top, sig)
    return (sig & top) | (np.signbit(v).astype(np.uint32) << np.uint32(spec.bits))


def decode_array(code: np.ndarray, spec: CodecSpec) -> np.ndarray:
    sig = (code & np.uint32((1 << spec.bits) - 1)) << np.uint32(23 - spec.bits)
    size = (sig | np.uint32((127 + spec.n) << 23)).view(np.float32) - np.float32(2.0**spec.n)
    sign = (code >> np.uint32(spec.bits) & np.uint32(1)) << np.uint32(31)
    return (size.view(np.uint32) | sign).view(np.float32)


def quantise_array(v: np.ndarray, spec: CodecSpec) -> np.ndarray:
    return decode_array(encode_array(v, spec), spec) if spec.bits else v


def pack(v: np.ndarray, spec: CodecSpec) -> bytes:
    """Stored bytes of values: four codes in 12 bytes, two in 4, little-endian; without a code the values' own bytes."""
    if not spec.bits:
        return np.ascontiguousarray(v).tobytes()
    code = encode_array(v, spec).ravel()
    if spec.bits == 15:
        return code.astype("<u2").tobytes()
    c = np.append(code, np.zeros(-len(code) % 4, np.uint32)).reshape(-1, 4)
    words = np.empty((len(c), 3), "<u4")
    for k in range(3):  # the k-th word has what is left of code k and the start of the next
        words[:, k] = c[:, k] >> np.uint32(8 * k) | c[:, k + 1] << np.uint32(24 - 8 * k)
    return words.tobytes()[: 3 * len(code)]


def unpack(data: bytes, spec: CodecSpec, kind: type = np.float32) -> np.ndarray:
    if not spec.bits:
        return np.frombuffer(data, kind)
    if spec.bits == 15:
        return decode_array(np.frombuffer(data, "<u2").astype(np.uint32), spec)
    n = len(data) // 3
    words = np.frombuffer(bytes(data) + bytes(-3 * n % 12), "<u4").reshape(-1, 3)
    code = np.empty((len(words), 4), np.uint32)
    code[:, 0] = words[:, 0]
    for k in (1, 2):
        code[:, k] = words[:, k - 1] >> np.uint32(32 - 8 * k) | words[:, k] << np.uint32(8 * k)
    code[:, 3] = words[:, 2] >> np.uint32(8)
    return decode_array(code.ravel()[:n] & np.uint32(0xFFFFFF), spec)


def pack_column(codes: Column, bits: int) -> Column:
    """Stored bytes of an array of codes by built-ins: the bytes of each code turned to little-endian in hexadecimal."""
    digits = 6 if bits == 23 else 4
    text = lambda c: F.lpad(F.hex(c), digits, "0")
    turned = lambda s: F.concat(*[F.substring(s, digits - 1 - k, 2) for k in range(0, digits, 2)])
    return F.unhex(F.array_join(F.transform(codes, lambda c: turned(text(c))), ""))


def unpack_column(data: Column, bits: int) -> Column:
    """Codes from stored bytes by built-ins."""
    digits = 6 if bits == 23 else 4
    s = F.hex(data)
    count = (F.octet_length(data) / (digits // 2)).cast("int")
    at = F.when(count > 0, F.sequence(F.lit(0), count - 1)).otherwise(F.array().cast("array<int>"))

    def one(k: Column) -> Column:
        part = F.substring(s, k * digits + 1, F.lit(digits))
        return F.conv(F.concat(*[F.substring(part, digits - 1 - j, 2) for j in range(0, digits, 2)]), 16, 10).cast("long")

    return F.transform(at, one)


def haar_sizes(row: np.ndarray, step: float) -> tuple[np.ndarray, int]:
    """One level of a Haar transform with quantised parts: what it restores, and the bytes of its non-zero parts.

    An experiment on the size that a wavelet code would have; three bytes a
    part that isn't zero and a bit for each part.
    """
    v = np.append(row, row[-1:]) if len(row) % 2 else row
    mean, half = (v[::2] + v[1::2]) / 2, (v[::2] - v[1::2]) / 2
    q = [np.rint(x / step) for x in (mean, half)]
    out = np.empty(len(v))
    out[::2], out[1::2] = (q[0] + q[1]) * step, (q[0] - q[1]) * step
    return out[: len(row)], int(3 * sum(np.count_nonzero(x) for x in q) + -(-len(v) // 8))
