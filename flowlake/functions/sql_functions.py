"""Functions for SQL users."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


class CurveCover:
    """Code intervals of a box of atoms (ends inclusive), by descent into octants: aligned cubes are one interval."""

    def eval(self, x0: int, x1: int, y0: int, y1: int, z0: int, z1: int):
        lo, hi = (x0, y0, z0), (x1, y1, z1)
        level = max(1, max(hi).bit_length())
        runs: list[list[int]] = []

        def visit(corner: tuple[int, int, int], code: int, k: int) -> None:
            side = 1 << k
            if any(c > h or c + side - 1 < a for c, a, h in zip(corner, lo, hi)):
                return
            if all(a <= c and c + side - 1 <= h for c, a, h in zip(corner, lo, hi)):
                first, last = code << 3 * k, (code + 1 << 3 * k) - 1
                if runs and runs[-1][1] == first - 1:
                    runs[-1][1] = last
                else:
                    runs.append([first, last])
                return
            half = side >> 1
            for o in range(8):
                visit((corner[0] + half * (o >> 2), corner[1] + half * (o >> 1 & 1), corner[2] + half * (o & 1)), code * 8 + o, k - 1)

        visit((0, 0, 0), 0, level)
        for r in runs:
            yield r[0], r[1]


def register(spark: SparkSession) -> None:
    spark.udtf.register("curve_cover", udtf(CurveCover, returnType="lo bigint, hi bigint"))
