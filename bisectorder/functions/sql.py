"""Scalar SQL functions of the size model and the gain estimators."""

from __future__ import annotations

from ..operators.gains import LOG2_E


def register_sql_functions(spark) -> None:
    log0 = "IF({x} > 0, log2({x}), 0D)"
    inside = f"({{x}}) * log1p(1D / greatest({{x}}, 1)) * {LOG2_E}D"
    l0 = lambda x: log0.format(x=x)
    inn = lambda x: inside.format(x=x)
    make = "CREATE OR REPLACE TEMPORARY FUNCTION "
    spark.sql(make + "list_bits(f BIGINT, n BIGINT) RETURNS DOUBLE RETURN f * (log2(n) - log2(f + 1))")
    spark.sql(make + f"gain_face(l BIGINT, r BIGINT) RETURNS DOUBLE RETURN {l0('r')} - {l0('l')}")
    spark.sql(make + f"gain_linear(l BIGINT, r BIGINT) RETURNS DOUBLE RETURN log2(r + 2) - {l0('l')} - {LOG2_E}D / (r + 1)")
    spark.sql(make + f"gain_exact(l BIGINT, n1 BIGINT, r BIGINT, n2 BIGINT) RETURNS DOUBLE RETURN ({l0('n1')} - {l0('l')} - {inn('l')}) - ({l0('n2')} - log2(r + 1) - {inn('r + 1')})")
