"""The keyless operations as SQL functions, so that SQL text can use them: native expressions, no Python in the rows' path."""

from __future__ import annotations

from pyspark.sql import SparkSession

from veil.arith import M32, P

_LOW = f"((a & {M32}L) + (b & {M32}L))"
_ADD = f"shiftleft(shiftrightunsigned(a, 32) + shiftrightunsigned(b, 32) + shiftrightunsigned({_LOW}, 32), 32) | ({_LOW} & {M32}L)"
_RUN = "STRUCT<lo: BIGINT, hi: BIGINT, step: BIGINT, card: BIGINT>"

#: name: (parameters, result, expression)
FUNCTIONS = {
    "veil_add64": ("a BIGINT, b BIGINT", "BIGINT", _ADD),
    "veil_neg64": ("a BIGINT", "BIGINT", "veil_add64(~a, 1L)"),
    "veil_sub64": ("a BIGINT, b BIGINT", "BIGINT", "veil_add64(a, veil_neg64(b))"),
    "veil_mulmod": ("a BIGINT, b BIGINT", "BIGINT", f"CAST(pmod(CAST(a AS DECIMAL(19,0)) * CAST(b AS DECIMAL(19,0)), CAST({P}L AS DECIMAL(19,0))) AS BIGINT)"),
    "veil_swap": (f"c STRUCT<v: BIGINT, pos: ARRAY<{_RUN}>, neg: ARRAY<{_RUN}>>", f"STRUCT<v: BIGINT, pos: ARRAY<{_RUN}>, neg: ARRAY<{_RUN}>>", "named_struct('v', veil_neg64(c.v), 'pos', c.neg, 'neg', c.pos)"),
}


def register(spark: SparkSession) -> list[str]:
    """Defines the functions, and veil_ids(lo, hi, step), a table of a run's ids, in the session. Returns their names."""
    for name, (parameters, result, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {result} RETURN {body}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION veil_ids(lo BIGINT, hi BIGINT, step BIGINT) RETURNS TABLE(id BIGINT) RETURN SELECT explode(sequence(lo, hi, step))")
    return [*FUNCTIONS, "veil_ids"]
