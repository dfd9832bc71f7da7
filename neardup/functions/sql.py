"""SQL surface: temporary functions that inline into plans, and a table function for routing."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

_FUNCTIONS = {
    "nd_tokens(t STRING) RETURNS ARRAY<STRING>": r"filter(split(lower(coalesce(t, '')), '[^\\p{L}\\p{N}]+'), w -> w <> '')",
    "nd_shingles(w ARRAY<STRING>, k INT) RETURNS ARRAY<BIGINT>": (
        "CASE WHEN size(w) > 0 THEN array_distinct(transform(sequence(0, size(w) - 1), "
        "i -> xxhash64(array_join(transform(sequence(0, k - 1), j -> coalesce(get(w, i + j), '_')), ' ')))) ELSE CAST(array() AS ARRAY<BIGINT>) END"
    ),
    "nd_jaccard(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS DOUBLE": (
        "CASE WHEN size(a) + size(b) > 0 THEN size(array_intersect(a, b)) / (size(a) + size(b) - size(array_intersect(a, b))) END"
    ),
    "nd_length_vector(w ARRAY<STRING>, n INT) RETURNS ARRAY<INT>": (
        "transform(sequence(0, n - 1), d -> size(filter(w, x -> CAST(conv(substr(md5(x), 1, 8), 16, 10) AS BIGINT) % n = d)))"
    ),
    "nd_bounding_box(v ARRAY<INT>, tau DOUBLE, rho DOUBLE) RETURNS ARRAY<STRUCT<lo: DOUBLE, hi: DOUBLE>>": (
        "transform(v, x -> named_struct('lo', x * tau / rho, 'hi', x * rho / tau))"
    ),
    "nd_simhash(s ARRAY<BIGINT>) RETURNS BIGINT": (
        "aggregate(sequence(0, 63), 0L, (acc, i) -> acc | CASE WHEN 2 * aggregate(s, 0, (n, x) -> n + CAST(shiftrightunsigned(x, i) & 1 AS INT)) > size(s) THEN shiftleft(1L, i) ELSE 0L END)"
    ),
}


@udtf(returnType="cell_id: bigint")
class RouteCells:
    """Cells of a product grid that a page's box meets, for SQL users; the engine uses explode instead.

    Arguments: length vector, left bounds per dimension, tau, rho.
    """

    def eval(self, vec: list, bounds: list, tau: float, rho: float):
        cells, place = [0], 1
        for v, b in zip(vec, bounds, strict=True):
            at = lambda x, b=b: max(0, sum(y <= x for y in b) - 1)
            lo, hi = at(v * tau / rho), at(v * rho / tau)
            cells = [c + i * place for i in range(lo, hi + 1) for c in cells]
            place *= len(b)
        for c in sorted(cells):
            yield (c,)


def register(spark: SparkSession) -> None:
    """Makes nd_tokens, nd_shingles, nd_jaccard, nd_length_vector, nd_bounding_box, nd_simhash and nd_route known to SQL."""
    for head, body in _FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udtf.register("nd_route", RouteCells)
