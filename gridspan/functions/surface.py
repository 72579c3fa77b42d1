"""Functions for SQL users: the grid rule, mixed parts, and a table function of generated edges."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .mixing import LIMIT, ROUNDS


def register_sql(spark: SparkSession) -> None:
    """SQL functions, inlined by the optimizer, so that plans stay within code generation."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION grid_part(ri INT, rj INT, p_r INT) RETURNS INT RETURN CAST(ri % p_r + (rj div p_r) * p_r AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION block_part(i BIGINT, n BIGINT, p INT) RETURNS INT RETURN CAST(least((i * p) div n, p - 1) AS INT)")


def mix_int(i: int, seed: int = 0) -> int:
    """The portable mix for plain numbers."""
    h = ((i ^ (i >> 31)) & LIMIT) ^ ((seed * 40503 + 977) & LIMIT)
    for factor, shift in ROUNDS:
        h = (h * factor + 12345) & LIMIT
        h ^= h >> shift
    return h


@udtf(returnType="i BIGINT, j BIGINT")
class rmat_edges:  # noqa: N801
    """Edges block * size .. of the quadrant generator."""

    def eval(self, block: int, size: int, scale: int, seed: int) -> Iterator[tuple[int, int]]:
        from gridspan.sources.generators import QUADRANTS

        a, b, c, _ = (int(q * 2**31) for q in QUADRANTS)
        for e in range(block * size, (block + 1) * size):
            i = j = 0
            for bit in range(scale):
                draw = mix_int(e, seed * 1000 + 17 * bit)
                i |= (draw >= a + b) << bit
                j |= (a <= draw < a + b or draw >= a + b + c) << bit
            yield i, j
