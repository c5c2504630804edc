"""Type bits in the id: 16 high bits for the type, 48 low bits for the id, so sorting groups neighbours by type.

Spark's longs are signed; types are limited to 15 bits so that the order between types is kept.
"""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

ID_BITS = 48
MAX_ID = (1 << ID_BITS) - 1
MAX_TYPE = (1 << 15) - 1


def encode_type(ntype: Column, nid: Column, checked: bool = True) -> Column:
    """The code of a typed id; values outside the limits raise unless unchecked."""
    code = F.shiftleft(ntype.cast("long"), ID_BITS).bitwiseOR(nid.cast("long"))
    if not checked:
        return code
    fits = ntype.between(0, MAX_TYPE) & nid.between(0, MAX_ID)
    return F.when(fits | ntype.isNull() | nid.isNull(), code).otherwise(F.raise_error(F.lit("type or id is out of range")).cast("long"))


def decode_type(code: Column) -> Column:
    return F.shiftrightunsigned(code, ID_BITS).cast("int")


def decode_id(code: Column) -> Column:
    return code.bitwiseAND(F.lit(MAX_ID))


def type_range(ntype: int) -> tuple[int, int]:
    """Codes of a type: first, and first of the next."""
    return ntype << ID_BITS, (ntype + 1) << ID_BITS


def register(spark: SparkSession) -> None:
    """SQL functions of this session; they are inlined as expressions."""
    for name, args, kind, body in (
        ("encode_type", "t BIGINT, i BIGINT", "BIGINT", f"shiftleft(t, {ID_BITS}) | i"),
        ("decode_type", "c BIGINT", "BIGINT", f"shiftrightunsigned(c, {ID_BITS})"),
        ("decode_id", "c BIGINT", "BIGINT", f"c & {MAX_ID}L"),
        ("vector_dot", "a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
