"""Role ids: ``domain * 10^13 + kind * 10^11 + key``, and their names."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

DOMAIN, KIND = 10**13, 10**11
#: Kinds of roles, fixed values.
REGION, NATION, CUSTOMER, ORDER, PART, USER, LANG, LANG_SOURCE, DOCUMENT, EVENT, TURN, HOST, PAGE, SUPPLIER = range(1, 15)


def role_id(domain, kind: int, key) -> Column:
    lit = lambda x: x.cast("long") if isinstance(x, Column) else F.lit(x).cast("long")
    return lit(domain) * DOMAIN + lit(kind) * KIND + lit(key)


def role_domain(role) -> Column:
    return F.floor((F.col(role) if isinstance(role, str) else role) / DOMAIN).cast("int")


def role_kind(role) -> Column:
    c = F.col(role) if isinstance(role, str) else role
    return F.floor((c % DOMAIN) / KIND).cast("int")


def role_key(role) -> Column:
    c = F.col(role) if isinstance(role, str) else role
    return c % KIND


def role_name(role) -> Column:
    """The external name, domain letter and number: ``b:10`` for domain 1, key 10."""
    return F.concat(F.chr(role_domain(role) + 97), F.lit(":"), role_key(role).cast("string"))


def register(spark: SparkSession) -> None:
    """The same as SQL functions, without Python in them."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION role_id(d BIGINT, k BIGINT, n BIGINT) RETURNS BIGINT RETURN d * {DOMAIN} + k * {KIND} + n")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION role_domain(r BIGINT) RETURNS INT RETURN CAST(floor(r / {DOMAIN}) AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION mask_value(level STRING, v STRING) RETURNS STRING RETURN CASE WHEN level = 'full' THEN v WHEN level = 'partial' THEN concat(substring(v, 1, 3), '***') ELSE sha2(v, 256) END")
