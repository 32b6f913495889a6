"""Local motif counts as Column expressions and as SQL functions.

Products of three overlaps may pass 64 bits, so triple counts are DECIMAL(38,0); pair
and path counts of one sampling unit fit BIGINT.
"""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

WIDE = "decimal(38,0)"


def _col(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def binom2(k: Column | str) -> Column:
    k = _col(k).cast("long")
    return F.shiftright(k * (k - 1), 1)


def binom3(k: Column | str) -> Column:
    k = _col(k).cast(WIDE)
    return (k * (k - 1) * (k - 2) / 6).cast(WIDE)


def butterfly_local(xi: Column | str) -> Column:
    """Butterflies through a same-side pair with ``xi`` common neighbours."""
    xi = F.coalesce(_col(xi), F.lit(0)).cast("long")
    return F.shiftright(xi * (xi - 1), 1)


def bitriangle_local(a: Column | str, b: Column | str, c: Column | str, t: Column | str) -> Column:
    """Six-cycles through a same-side triple with pair overlaps a, b, c and triple overlap t."""
    a, b, c, t = (F.coalesce(_col(x), F.lit(0)).cast("decimal(18,0)") for x in (a, b, c, t))
    cube = ((a * b).cast("decimal(20,0)") * c).cast(WIDE)
    return (cube - ((a + b + c - 2).cast("decimal(19,0)") * t).cast(WIDE)).cast(WIDE)


def three_path_local(du: Column | str, dr: Column | str) -> Column:
    """Paths of three edges whose middle edge joins degrees du and dr."""
    return (_col(du) - 1) * (_col(dr) - 1)


def four_path_local(xi: Column | str, du: Column | str, dv: Column | str) -> Column:
    """Paths of four edges around the pair's common neighbours, centred on the other side."""
    xi = F.coalesce(_col(xi), F.lit(0)).cast("long")
    return xi * ((_col(du) - 1) * (_col(dv) - 1) - (xi - 1))


def register(spark: SparkSession) -> None:
    """The same local values as temporary SQL functions, which Catalyst inlines."""
    for text in (
        "bfly_local(xi BIGINT) RETURNS BIGINT RETURN shiftright(xi * (xi - 1), 1)",
        "bitri_local(a BIGINT, b BIGINT, c BIGINT, t BIGINT) RETURNS DECIMAL(38,0) RETURN CAST(a AS DECIMAL(18,0)) * b * c - (a + b + c - 2) * CAST(t AS DECIMAL(18,0))",
        "three_path_local(du BIGINT, dr BIGINT) RETURNS BIGINT RETURN (du - 1) * (dr - 1)",
        "four_path_local(xi BIGINT, du BIGINT, dv BIGINT) RETURNS BIGINT RETURN xi * ((du - 1) * (dv - 1) - (xi - 1))",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
