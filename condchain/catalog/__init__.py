"""Queries by inventory key, with SQL twins written by themselves."""

from condchain.catalog import evaluation, methods, streams, surface

PARTS = [methods, surface, evaluation, streams]


def queries() -> dict:
    return {k: v for part in PARTS for k, v in part.queries().items()}


def oracle_sql() -> dict[str, str]:
    return {k: v for part in PARTS for k, v in part.oracle_sql().items()}
