"""Order-preserving variable-length code of signed integers, as column expressions.

The first byte tells sign and length. Fixed values, by total bytes 1 to 9: payload bits 6,
13, 20, 27, 34, 40, 48, 56, 64; first byte of zero and positive values from 80, C0, E0, F0,
F8, FC, FD, FE, FF, and of negative values from 40, 20, 10, 08, 04, 03, 02, 01, 00 (hex). The
payload is the value's low bits in two's complement; every value takes its shortest class.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

BITS = (6, 13, 20, 27, 34, 40, 48, 56, 64)
POSITIVE = (0x80, 0xC0, 0xE0, 0xF0, 0xF8, 0xFC, 0xFD, 0xFE, 0xFF)
NEGATIVE = (0x40, 0x20, 0x10, 0x08, 0x04, 0x03, 0x02, 0x01, 0x00)


def vl_length(value: Column) -> Column:
    """Total bytes of the code of a bigint."""
    out = F.when(value.between(-(1 << BITS[0]), (1 << BITS[0]) - 1), 1)
    for n, bits in enumerate(BITS[1:-1], 2):
        out = out.when(value.between(-(1 << bits), (1 << bits) - 1), n)
    return out.otherwise(9)


def vl_hex(value: Column) -> Column:
    """The code in upper-case hex digits."""

    def coded(n: int) -> Column:
        if n >= 6:
            head = F.when(value >= 0, F.lit(f"{POSITIVE[n - 1]:02X}")).otherwise(F.lit(f"{NEGATIVE[n - 1]:02X}"))
            width = 2 * (n - 1)
            return F.concat(head, F.substring(F.lpad(F.hex(value), 16, "0"), 17 - width, width))
        bits = BITS[n - 1]
        body = value.bitwiseAND(F.lit((1 << bits) - 1))
        head = F.when(value >= 0, F.lit(POSITIVE[n - 1] << (8 * (n - 1)))).otherwise(F.lit(NEGATIVE[n - 1] << (8 * (n - 1))))
        return F.lpad(F.hex(body + head), 2 * n, "0")

    length = vl_length(value)
    out = F.when(length == 1, coded(1))
    for n in range(2, 10):
        out = out.when(length == n, coded(n))
    return out


def vl_encode(value: Column) -> Column:
    """The code as bytes; bytes compare as the values do."""
    return F.unhex(vl_hex(value))


def vl_key(*values: Column) -> Column:
    """Codes of several values one after another: bytes compare as the tuples do."""
    return F.concat(*(vl_encode(v) for v in values))


def code_length(first: Column) -> Column:
    """Total bytes of a code from its first byte (0 to 255)."""
    starts = [(0xFF, 9), (0xFE, 8), (0xFD, 7), (0xFC, 6), (0xF8, 5), (0xF0, 4), (0xE0, 3), (0xC0, 2), (0x40, 1), (0x20, 2), (0x10, 3), (0x08, 4), (0x04, 5), (0x03, 6), (0x02, 7), (0x01, 8)]
    out = F.when(first >= starts[0][0], starts[0][1])
    for low, n in starts[1:]:
        out = out.when(first >= low, n)
    return out.otherwise(9)


def _number(hex_digits: Column) -> Column:
    """Bigint of up to 16 hex digits, as two's complement where there are 16."""
    high = F.conv(F.substring(F.lpad(hex_digits, 16, "0"), 1, 8), 16, 10).cast("bigint")
    low = F.conv(F.right(hex_digits, F.lit(8)), 16, 10).cast("bigint")
    return F.shiftleft(high, 32).bitwiseOR(low)


def _let(value: Column, body) -> Column:
    """Evaluate ``value`` once and use it in ``body`` as often as needed."""
    return F.element_at(F.transform(F.array(value), body), 1)


def vl_decode(code: Column, start: Column | int = 1) -> Column:
    """The value whose code begins at byte ``start`` (from 1) of a longer key."""
    at = F.lit(start) if isinstance(start, int) else start

    def value(x: Column) -> Column:
        first, whole = x["first"], x["whole"]
        positive = first >= 0x80
        out = F.when(x["n"] == 1, first.cast("bigint").bitwiseAND(F.lit(63)) - F.when(positive, 0).otherwise(64))
        for k in range(2, 9):
            low = x["number"].bitwiseAND(F.lit((1 << BITS[k - 1]) - 1))
            out = out.when(x["n"] == k, low - F.when(positive, 0).otherwise(1 << BITS[k - 1]))
        return out.otherwise(_number(F.substring(whole, 3, 16)))

    def numbered(x: Column) -> Column:
        whole = F.substring(x["digits"], F.lit(1), 2 * x["n"])
        # the last sixteen digits hold every payload up to eight bytes
        return F.struct(x["n"].alias("n"), x["first"].alias("first"), whole.alias("whole"), _number(F.right(whole, F.lit(16))).alias("number"))

    digits = F.substring(F.hex(code), 2 * at - 1, F.lit(18))
    head = _let(digits, lambda d: F.struct(d.alias("digits"), F.conv(F.substring(d, 1, 2), 16, 10).cast("int").alias("first")))
    sized = _let(head, lambda x: F.struct(x["digits"].alias("digits"), x["first"].alias("first"), code_length(x["first"]).alias("n")))
    return _let(_let(sized, numbered), value)


def fixed_header_length(value: Column) -> Column:
    """Total bytes with a fixed five-bit length header: 3 payload bits in the first byte, then 8 in each."""
    out = F.when(value.between(-(1 << 3), (1 << 3) - 1), 1)
    for n in range(2, 9):
        limit = 1 << (3 + 8 * (n - 1))
        out = out.when(value.between(-limit, limit - 1), n)
    return out.otherwise(9)


def vl_encode_np(values: np.ndarray) -> list[bytes]:
    """The code by integer arithmetic in Python."""
    out = []
    for v in values.tolist():
        n = next((k for k, b in enumerate(BITS, 1) if -(1 << b) <= v < 1 << b), 9)
        bits = BITS[n - 1]
        head = (POSITIVE if v >= 0 else NEGATIVE)[n - 1] << (8 * (n - 1))
        out.append((head | (v & ((1 << bits) - 1))).to_bytes(n, "big"))
    return out


def vl_length_np(values: np.ndarray) -> np.ndarray:
    """Total bytes of the codes of whole numbers."""
    return 1 + np.searchsorted(np.array([1 << b for b in BITS[:-1]], np.int64), np.where(values < 0, ~values, values), "right")


def key_bytes_np(key: list[np.ndarray]) -> np.ndarray:
    """Bytes of whole keys."""
    return sum(vl_length_np(k) for k in key)


def gap_bytes_np(key: list[np.ndarray], prior: list[np.ndarray]) -> np.ndarray:
    """Bytes of keys of three numbers that store only their difference from the key before."""
    (k1, k2, k3), (p1, p2, p3) = key, prior
    new1 = vl_length_np(k1 - p1) + vl_length_np(k2) + vl_length_np(k3)
    new2 = 1 + vl_length_np(k2 - p2) + vl_length_np(k3)
    return np.where(k1 != p1, new1, np.where(k2 != p2, new2, 2 + vl_length_np(k3 - p3)))


@F.pandas_udf(T.BinaryType())
def vl_encode_udf(values: pd.Series) -> pd.Series:
    """The code as a pandas function over batches, a cross-check of the column expression; nulls stay null."""
    known = values.notna()
    out = pd.Series([None] * len(values), dtype=object)
    out[known.to_numpy()] = vl_encode_np(values[known].to_numpy(np.int64))
    return out


#: DuckDB twins as text macros: {x} is the value.
SQL_LENGTH = "CASE " + " ".join(f"WHEN {{x}} BETWEEN {-(1 << b)} AND {(1 << b) - 1} THEN {n}" for n, b in enumerate(BITS[:-1], 1)) + " ELSE 9 END"
SQL_FIXED = "CASE " + " ".join(f"WHEN {{x}} BETWEEN {-(1 << (3 + 8 * (n - 1)))} AND {(1 << (3 + 8 * (n - 1))) - 1} THEN {n}" for n in range(1, 9)) + " ELSE 9 END"


def sql_hex(x: str) -> str:
    """DuckDB text of the code in hex, for bigint expressions."""
    wide = f"(CASE WHEN {x} < 0 THEN CAST({x} AS HUGEINT) + CAST(18446744073709551616 AS HUGEINT) ELSE CAST({x} AS HUGEINT) END)"
    arms = []
    for n, bits in enumerate(BITS, 1):
        low, high = -(1 << bits), (1 << bits) - 1
        test = f"WHEN {x} BETWEEN {low} AND {high} THEN" if n < 9 else "ELSE"
        if n < 9:
            head = f"(CASE WHEN {x} >= 0 THEN CAST({POSITIVE[n - 1] << (8 * (n - 1))} AS HUGEINT) ELSE CAST({NEGATIVE[n - 1] << (8 * (n - 1))} AS HUGEINT) END)"
            arms.append(f"{test} lpad(to_hex(({wide} % CAST({1 << bits} AS HUGEINT)) + {head}), {2 * n}, '0')")
        else:
            arms.append(f"{test} concat(CASE WHEN {x} >= 0 THEN 'FF' ELSE '00' END, lpad(to_hex({wide}), 16, '0'))")
    return "upper(CASE " + " ".join(arms) + " END)"
