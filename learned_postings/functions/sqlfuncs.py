"""Functions registered for SQL text, and table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def register(spark: SparkSession) -> None:
    """lpc_* functions as SQL expressions, inlined by the optimizer; and the table function decode_segment."""
    length = "case when x <= 0 then 0 else length(bin(x)) end"
    for text in (
        f"lpc_bit_length(x bigint) returns int return {length}",
        f"lpc_scale_eps(x bigint) returns bigint return shiftleft(1L, {length}) - 1",
        f"lpc_residual_bits(x bigint) returns int return case when x = 0 then 0 else {length} + 1 end",
        "lpc_zigzag(x bigint) returns bigint return shiftleft(x, 1) ^ shiftright(x, 63)",
        "lpc_unzigzag(x bigint) returns bigint return shiftrightunsigned(x, 1) ^ -(x & 1L)",
        "lpc_eps_star(v double) returns double return 4.553383797572 * sqrt(v)",
        "lpc_itlb(u bigint, n bigint) returns double return n * (1.4426950408889634 + log2(u / n))",
        "lpc_predict(i bigint, dx bigint, dy bigint, x_lo bigint, y_lo bigint) returns bigint return case when dx = 0 then y_lo else (dy * (i - x_lo) + cast(sign(i - x_lo) as bigint) * (dx div 2)) div dx + y_lo end",
    ):
        spark.sql(f"create or replace temporary function {text}")
    spark.udtf.register("decode_segment", decode_segment)


@F.udtf(returnType=T.StructType([T.StructField("pos", T.LongType()), T.StructField("key", T.LongType())]))
class decode_segment:  # noqa: N801
    """decode_segment(s, dx, dy, x_lo, y_lo, residuals): the keys of one segment."""

    def eval(self, s: int, dx: int, dy: int, x_lo: int, y_lo: int, residuals: list):
        half = dx // 2
        for i, r in enumerate(residuals, s):
            d = i - x_lo
            num = abs(dy * d) + (half if d else 0)
            yield i, (0 if dx == 0 else (num // dx if d >= 0 else -(num // dx))) + y_lo + r
