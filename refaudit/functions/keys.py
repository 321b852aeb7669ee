"""Key status and text helpers."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column
from pyspark.sql import functions as F

MATCHED, PLACEHOLDER, DANGLING, ABSENT = STATUSES = ("MATCHED", "PLACEHOLDER", "DANGLING", "ABSENT")


def key_status(fk: Column, pk: Column, placeholder: Iterable = ()) -> Column:
    """Status of a foreign key after a left join: `pk` is null where no partner was found."""
    held = tuple(placeholder)
    out = F.when(fk.isNull(), F.lit(ABSENT)).when(pk.isNull(), F.lit(DANGLING))
    return (out.when(pk.isin(*held), F.lit(PLACEHOLDER)) if held else out).otherwise(F.lit(MATCHED))


def is_real(pk: Column, placeholder: Iterable = ()) -> Column:
    """Whether a key found a partner other than the placeholder. A null key compares as unknown, so both tests stand."""
    held = tuple(placeholder)
    return pk.isNotNull() & ~F.coalesce(pk.isin(*held), F.lit(False)) if held else pk.isNotNull()


def is_placeholder(pk: Column, placeholder: Iterable = ()) -> Column:
    held = tuple(placeholder)
    return F.coalesce(pk.isin(*held), F.lit(False)) if held else F.lit(False)


def clean_code(code: Column) -> Column:
    """A textual key with the differences removed that are none: outer blanks and case."""
    return F.nullif(F.upper(F.trim(code)), F.lit(""))


def money(c: Column) -> Column:
    """A double as a decimal of two places, so that sums do not depend on their order."""
    return c.cast("decimal(18,2)")


def register_sql(spark) -> None:
    """key_status(fk, pk, placeholder) for SQL text; a plain expression that Catalyst inlines."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION key_status(fk BIGINT, pk BIGINT, placeholder BIGINT) RETURNS STRING "
        f"RETURN CASE WHEN fk IS NULL THEN '{ABSENT}' WHEN pk IS NULL THEN '{DANGLING}' WHEN pk = placeholder THEN '{PLACEHOLDER}' ELSE '{MATCHED}' END"
    )
