"""Scalar expressions in the SQL of both engines, and the same as columns.

Pseudo-random numbers come from md5, which every SQL engine computes alike, and the
normal distribution from a rational approximation, since ``erf`` is missing.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The approximation of the normal distribution function by a polynomial of degree five in 1 / (1 + p z), error below 1e-7.
CDF_P = 0.2316419
CDF_B = (0.319381530, -0.356563782, 1.781477937, -1.821255978, 1.330274429)
INV_ROOT_2PI = 0.3989422804014327


def hex8(expr: str, spark: bool) -> str:
    """SQL: the first eight hexadecimal digits of md5 of a string, as a long."""
    return f"cast(conv(substr(md5({expr}), 1, 8), 16, 10) as bigint)" if spark else f"CAST(('0x' || substr(md5({expr}), 1, 8)) AS BIGINT)"


def uniform(expr: str, spark: bool) -> str:
    """SQL: a number from [0, 1) that depends on a string only."""
    return f"({hex8(expr, spark)} / 4294967296.0D)" if spark else f"(CAST({hex8(expr, spark)} AS DOUBLE) / 4294967296.0)"


def uniform_col(*parts: Column | str | int) -> Column:
    """A number from [0, 1) from the text of the parts."""
    text = F.concat_ws("|", *[(p if isinstance(p, Column) else F.lit(p)).cast("string") for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("bigint") / F.lit(4294967296.0)


def normal_pdf(z: Column) -> Column:
    return F.lit(INV_ROOT_2PI) * F.exp(-z * z / 2)


def normal_cdf(z: Column) -> Column:
    t = 1 / (1 + F.lit(CDF_P) * F.abs(z))
    poly = F.lit(0.0)
    for b in reversed(CDF_B):
        poly = (poly + F.lit(b)) * t
    upper = normal_pdf(z) * poly
    return F.when(z >= 0, 1 - upper).otherwise(upper)


def normal_cdf_sql(z: str) -> str:
    t = f"(1 / (1 + {CDF_P} * abs({z})))"
    poly = "0.0"
    for b in reversed(CDF_B):
        poly = f"(({poly} + {b}) * {t})"
    upper = f"({INV_ROOT_2PI} * exp(-({z}) * ({z}) / 2) * {poly})"
    return f"(CASE WHEN ({z}) >= 0 THEN 1 - {upper} ELSE {upper} END)"
