"""SQL names for the bit expressions, and table functions in Python."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="zlow: bigint, zhigh: bigint")
class CubeRanges:
    """Intervals of the interleaved key that cover a box of two dimensions, by
    descending the halves of the space to ``depth`` layers; neighbours are merged."""

    def eval(self, lo0: int, hi0: int, lo1: int, hi1: int, w: int, depth: int):
        out: list[list[int]] = []

        def walk(layer: int, p0: int, p1: int) -> None:
            rest = w - layer
            a, b = p0 << rest, p1 << rest
            top = (1 << rest) - 1
            if a > hi0 or a + top < lo0 or b > hi1 or b + top < lo1:
                return
            if layer == depth or (a >= lo0 and a + top <= hi0 and b >= lo1 and b + top <= hi1):
                z = 0
                for i in range(w):
                    z |= ((a >> i) & 1) << (2 * i + 1) | ((b >> i) & 1) << (2 * i)
                end = z + (1 << (2 * rest)) - 1
                if out and out[-1][1] + 1 == z:
                    out[-1][1] = end
                else:
                    out.append([z, end])
                return
            for h in range(4):
                walk(layer + 1, p0 << 1 | h >> 1, p1 << 1 | h & 1)

        walk(0, 0, 0)
        for a, b in out:
            yield a, b


@udtf(returnType="addr: bigint")
class CubeSlots:
    """Slot addresses between two masks, in order, by stepping to the next one."""

    def eval(self, m_low: int, m_high: int, k: int):
        if m_low & ~m_high:
            return
        full, h = (1 << k) - 1, m_low
        while True:
            yield (h,)
            if h == m_high:
                return
            h = (((h | (~m_high & full)) + 1) & m_high) | m_low


def register(spark: SparkSession) -> None:
    """Temporary SQL functions ``cube_lcp2`` and ``cube_slot_ok`` and the table
    functions ``cube_ranges`` and ``cube_slots``."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cube_lcp2(a0 BIGINT, a1 BIGINT, b0 BIGINT, b1 BIGINT, w INT) RETURNS INT RETURN CASE WHEN ((a0 ^ b0) | (a1 ^ b1)) = 0 THEN w ELSE w - length(bin((a0 ^ b0) | (a1 ^ b1))) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cube_slot_ok(h BIGINT, l BIGINT, u BIGINT) RETURNS BOOLEAN RETURN (h | l) = h AND (h & u) = h")
    spark.udtf.register("cube_ranges", CubeRanges)
    spark.udtf.register("cube_slots", CubeSlots)
