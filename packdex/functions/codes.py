"""Integer codes as Catalyst expressions: exact lengths (``bits_*``) and 0/1 strings (``str_*``) of values >= 1.

Everything is made of built-in integer functions, so that sizes of whole indexes are computed inside generated code.
Logarithms are taken from the binary notation, because floating ones are wrong next to powers of two.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from itertools import accumulate

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(x: Column | str | int) -> Column:
    return F.col(x) if isinstance(x, str) else F.lit(x).cast("bigint") if isinstance(x, int) else x


def flog2(x) -> Column:
    """Floor of the base-2 logarithm of a BIGINT of 1 or more."""
    return F.length(F.bin(_col(x).cast("bigint"))) - 1


def clog2(x) -> Column:
    """Ceiling of the base-2 logarithm of a BIGINT of 1 or more."""
    x = _col(x).cast("bigint")
    return F.when(x <= 1, 0).otherwise(flog2(F.greatest(x - 1, F.lit(1).cast("bigint"))) + 1)


def ceil_log2(n: int) -> int:
    return max(0, (n - 1).bit_length())


def div(a, b) -> Column:
    """Integer quotient of values of 0 or more."""
    a, b = _col(a).cast("bigint"), _col(b).cast("bigint")
    return F.call_function("div", a, b)


# --- lengths -----------------------------------------------------------------


def bits_unary(k) -> Column:
    return _col(k).cast("bigint")


def bits_gamma(x) -> Column:
    return (2 * flog2(x) + 1).cast("bigint")


def bits_delta(x) -> Column:
    low = flog2(x)
    return (low + 2 * flog2((low + 1).cast("bigint")) + 1).cast("bigint")


def bits_trunc(d, v) -> Column:
    """Length of ``d`` among ``v`` values when as many codes as possible are a bit shorter."""
    d, c = _col(d), clog2(v)
    short = F.call_function("shiftleft", F.lit(1).cast("bigint"), c) - _col(v)
    return F.when(_col(v) <= 1, 0).when(d < short, c - 1).otherwise(c).cast("bigint")


def bits_scaled(x, b) -> Column:
    """Buckets b, 2b, 4b, ... with unary selector."""
    k, d, v = scaled_parts(x, b)
    return k + 1 + bits_trunc(d, v)


def scaled_parts(x, b) -> tuple[Column, Column, Column]:
    """Bucket (from 0), offset in it, and its size, for the doubling vector scaled by ``b``."""
    x, b = _col(x).cast("bigint"), _col(b).cast("bigint")
    k = flog2(div(x - 1, b) + 1)
    size = F.call_function("shiftleft", F.lit(1).cast("bigint"), k)
    return k.cast("bigint"), x - 1 - b * (size - 1), b * size


def bits_golomb(x, b) -> Column:
    x, b = _col(x).cast("bigint"), _col(b).cast("bigint")
    return div(x - 1, b) + 1 + bits_trunc(F.pmod(x - 1, b), b)


def golomb_b(p, w) -> Column:
    """Best bucket size when each of ``w`` places is taken with chance p/w: a geometric model of the gaps."""
    p, w = _col(p).cast("double"), _col(w).cast("double")
    r = p / w
    return F.when(r >= 1, 1).otherwise(F.ceil(-F.ln(2 - r) / F.ln(1 - r))).cast("bigint")


def quantise_b(n, median) -> Column:
    """The scale that a decoder gets back from the quotient that is sent for it."""
    return F.greatest(div(n, scale_quotient(n, median)), F.lit(1).cast("bigint"))


def scale_quotient(n, median) -> Column:
    return F.greatest(div(n, median), F.lit(1).cast("bigint"))


# --- general vectors ---------------------------------------------------------


def vector_family(kind: str, first: int, ratio: int = 2, buckets: int = 24) -> list[int]:
    """Bucket sizes of a family: 'double' (first, 2 first, ...), 'geometric' (by ratio) or 'constant'."""
    step = {"double": 2, "geometric": ratio, "constant": 1}[kind]
    return [first * step**k for k in range(buckets)]


def vector_parts(x, vector: Sequence[int]) -> tuple[Column, Column, Column]:
    """Bucket number (from 1), offset and bucket size of ``x``; null beyond the vector."""
    x, ends = _col(x).cast("bigint"), list(accumulate(vector))
    array = lambda values: F.array(*(F.lit(v).cast("bigint") for v in values))
    k = F.size(F.filter(array(ends), lambda e: e < x)) + 1
    k = F.when(x <= ends[-1], k)
    start = F.element_at(array([0, *ends[:-1]]), k)
    return k.cast("bigint"), x - 1 - start, F.element_at(array(vector), k)


def bits_vector(x, vector: Sequence[int], selector: str = "unary", codes: dict[int, str] | None = None) -> Column:
    k, d, v = vector_parts(x, vector)
    chosen = {"unary": lambda: bits_unary(k), "gamma": lambda: bits_gamma(k), "binary": lambda: F.lit(ceil_log2(len(vector))), "huffman": lambda: F.length(selector_code(k - 1, codes or {}))}
    return chosen[selector]() + bits_trunc(d, v)


def selector_code(symbol, codes: dict[int, str]) -> Column:
    """The code word of a symbol, from a table of at most 64 rows."""
    return F.element_at(F.create_map(*(y for k, c in sorted(codes.items()) for y in (F.lit(k).cast("bigint"), F.lit(c)))), _col(symbol).cast("bigint"))


# --- strings -----------------------------------------------------------------


def str_unary(k) -> Column:
    return F.concat(F.repeat(F.lit("0"), (_col(k) - 1).cast("int")), F.lit("1"))


def str_gamma(x) -> Column:
    return F.concat(F.repeat(F.lit("0"), flog2(x)), F.bin(_col(x).cast("bigint")))


def _suffix(x) -> Column:
    return F.substring(F.bin(_col(x).cast("bigint")), 2, 64)


def str_delta(x) -> Column:
    return F.concat(str_gamma((flog2(x) + 1).cast("bigint")), _suffix(x))


def str_trunc(d, v) -> Column:
    d, c = _col(d).cast("bigint"), clog2(v)
    short = F.call_function("shiftleft", F.lit(1).cast("bigint"), c) - _col(v)
    pad = lambda n, width: F.call_function("lpad", F.bin(n), width.cast("int"), F.lit("0"))
    return F.when(_col(v) <= 1, "").when(d < short, pad(d, c - 1)).otherwise(pad(d + short, c))


def str_scaled(x, b) -> Column:
    k, d, v = scaled_parts(x, b)
    return F.concat(str_unary(k + 1), str_trunc(d, v))


def str_golomb(x, b) -> Column:
    x, b = _col(x).cast("bigint"), _col(b).cast("bigint")
    return F.concat(str_unary(div(x - 1, b) + 1), str_trunc(F.pmod(x - 1, b), b))


def str_vector(x, vector: Sequence[int], selector: str = "unary", codes: dict[int, str] | None = None) -> Column:
    k, d, v = vector_parts(x, vector)
    chosen = {"unary": lambda: str_unary(k), "gamma": lambda: str_gamma(k), "binary": lambda: F.call_function("lpad", F.bin(k - 1), F.lit(ceil_log2(len(vector))), F.lit("0")), "huffman": lambda: selector_code(k - 1, codes or {})}
    return F.concat(chosen[selector](), str_trunc(d, v))


def entropy_bits(count, total) -> Column:
    """What ``count`` values of equal kind among ``total`` take at least, by their frequency."""
    c, t = _col(count).cast("double"), _col(total).cast("double")
    return -c * F.ln(c / t) / math.log(2)
