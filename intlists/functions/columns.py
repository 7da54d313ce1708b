"""Column functions of the codecs: sizes, contexts, gaps and tiles without Python.

All are plain Catalyst expressions and stay inside whole-stage code generation
where Spark generates code for their parts. Values are bigint, at least 1.
"""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def bit_length32(c) -> Column:
    """Bits of the binary form; 1 has 1 bit."""
    return F.length(F.bin(_col(c))).cast("int")


def _total(arr, each) -> Column:
    return F.aggregate(F.transform(_col(arr), each), F.lit(0).cast("bigint"), lambda a, x: a + x.cast("bigint"))


def bytes_varbyte(arr) -> Column:
    """Seven-bit fragments."""
    return _total(arr, lambda v: F.ceil(bit_length32(v) / 7))


def data_bytes(arr) -> Column:
    """One to four whole bytes a value."""
    return _total(arr, lambda v: F.ceil(bit_length32(v) / 8))


def bytes_group(arr) -> Column:
    """Two control bits a value, four values a control byte, and the data bytes."""
    return F.ceil(F.size(_col(arr)) / 4) + data_bytes(arr)


def _greedy_units(arr, fits, empty) -> Column:
    """Number of units when values are put into the open unit while `fits(state, value)`
    returns a new state; state.n counts units, starting with an open empty one."""
    return F.aggregate(_col(arr), empty, fits, lambda s: s["n"])


def bytes_g8(arr) -> Column:
    """Groups of eight data bytes, whole values only, behind a descriptor byte."""
    start = F.struct(F.lit(0).cast("bigint").alias("n"), F.lit(8).alias("used"))

    def step(s, v):
        need = F.ceil(bit_length32(v) / 8).cast("int")
        fits = s["used"] + need <= 8
        return F.struct((s["n"] + F.when(fits, 0).otherwise(1)).cast("bigint").alias("n"), F.when(fits, s["used"] + need).otherwise(need).alias("used"))

    return 9 * F.aggregate(_col(arr), start, step, lambda s: s["n"])


def bits_packed(arr) -> Column:
    """Payload bits at the width of the largest value."""
    return (F.size(_col(arr)) * bit_length32(F.array_max(_col(arr)))).cast("bigint")


def bytes_packed(arr) -> Column:
    return 1 + F.ceil(bits_packed(arr) / 8)


def bytes_pfor_width(arr, w) -> Column:
    """A patched block at width w (0 to 32): width and exception count, packed low
    bits, and for each exception a position byte and its high bits as varbyte."""
    w = _col(w)
    low = F.ceil(F.size(_col(arr)) * w / 8)
    high = lambda v: F.call_function("shiftright", v, w.cast("int"))
    extra = _total(F.filter(_col(arr), lambda v: high(v) > 0), lambda v: 1 + F.ceil(bit_length32(high(v)) / 7))
    return (2 + low + extra).cast("bigint")


def pfor_width(arr, percent: int = 90) -> Column:
    """Smallest width that holds `percent` of the values."""
    a = _col(arr)
    sorted_ = F.array_sort(a)
    return bit_length32(F.element_at(sorted_, F.ceil(F.size(a) * percent / 100).cast("int")))


def bytes_pfor(arr) -> Column:
    return bytes_pfor_width(arr, pfor_width(arr))


def bytes_optpfor(arr) -> Column:
    return F.array_min(F.transform(F.sequence(F.lit(0), F.lit(32)), lambda w: bytes_pfor_width(arr, w)))


def bits_unary(arr) -> Column:
    return _total(arr, lambda v: v)


def bits_gamma(arr) -> Column:
    return _total(arr, lambda v: 2 * bit_length32(v) - 1)


def bits_delta(arr) -> Column:
    return _total(arr, lambda v: 2 * bit_length32(bit_length32(v)) - 1 + bit_length32(v) - 1)


def bits_rice(arr, k: int) -> Column:
    return _total(arr, lambda v: F.shiftright(v - 1, k) + 1 + k)


def context_loglog(c) -> Column:
    """Six contexts by the largest value, with limits 2, 4, 16, 256, 65536."""
    c = _col(c)
    out = F.lit(0)
    for limit in (2, 4, 16, 256, 65536):
        out = out + (c > limit).cast("int")
    return out


def context_log2(c) -> Column:
    """32 contexts: whole binary logarithm of the largest value."""
    return bit_length32(c) - 1


def context_max_median(largest, median, buckets: int = 8) -> Column:
    """Two-factor context: bit lengths of the largest and the median value, each in
    `buckets` classes of up to four bits."""

    def bucket(c):
        return F.least(F.floor(bit_length32(c) / 4), F.lit(buckets - 1)).cast("int")

    return bucket(_col(largest)) * buckets + bucket(_col(median))


def escape_units(c, b: int) -> Column:
    """Patch units of b bits that a rare value takes behind its code."""
    return F.greatest(F.lit(1), F.ceil(F.when(_col(c) > 1, bit_length32(_col(c) - 1)).otherwise(1) / b)).cast("int")


def gaps(arr) -> Column:
    """First differences with a start of 0."""
    a = _col(arr)
    return F.zip_with(a, F.concat(F.array(F.lit(0).cast("bigint")), F.slice(a, 1, F.greatest(F.size(a) - 1, F.lit(0)))), lambda x, y: x - y)


def prefix_sum(arr, base=0) -> Column:
    """Running sums behind a base."""
    start = _col(base).cast("bigint") if not isinstance(base, int) else F.lit(base).cast("bigint")
    none = F.array().cast("array<bigint>")
    return F.aggregate(
        _col(arr), F.struct(start.alias("s"), none.alias("out")),
        lambda a, x: F.struct((a["s"] + x).alias("s"), F.concat(a["out"], F.array(a["s"] + x)).alias("out")), lambda a: a["out"],
    )


def tiles(arr, length: int, step: int) -> Column:
    """Slices of `length` at every `step`-th place where a whole one fits."""
    a = _col(arr)
    last = F.size(a) - length
    return F.when(last >= 0, F.transform(F.sequence(F.lit(0), last, F.lit(step)), lambda i: F.slice(a, i + 1, length))).otherwise(F.array().cast("array<array<bigint>>"))


def ones_run_ahead(arr) -> Column:
    """For each place, how many ones follow from there on."""
    none = F.array().cast("array<bigint>")
    back = F.aggregate(
        F.reverse(_col(arr)), F.struct(F.lit(0).cast("bigint").alias("run"), none.alias("out")),
        lambda a, x: F.struct(F.when(x == 1, a["run"] + 1).otherwise(0).cast("bigint").alias("run"), F.concat(a["out"], F.array(F.when(x == 1, a["run"] + 1).otherwise(0).cast("bigint"))).alias("out")),
        lambda a: a["out"],
    )
    return F.reverse(back)


def register_sql(spark: SparkSession) -> list[str]:
    """The simpler ones as SQL functions of the session."""
    made = {
        "bit_length32": ("v BIGINT", "INT", "CAST(length(bin(v)) AS INT)"),
        "context_loglog": ("v BIGINT", "INT", "CAST(v > 2 AS INT) + CAST(v > 4 AS INT) + CAST(v > 16 AS INT) + CAST(v > 256 AS INT) + CAST(v > 65536 AS INT)"),
        "context_log2": ("v BIGINT", "INT", "CAST(length(bin(v)) AS INT) - 1"),
        "bytes_varbyte": ("a ARRAY<BIGINT>", "BIGINT", "aggregate(a, 0L, (s, v) -> s + CAST(ceil(length(bin(v)) / 7) AS BIGINT))"),
        "bits_gamma": ("a ARRAY<BIGINT>", "BIGINT", "aggregate(a, 0L, (s, v) -> s + CAST(2 * length(bin(v)) - 1 AS BIGINT))"),
    }
    for name, (args, kind, body) in made.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    return sorted(made)
