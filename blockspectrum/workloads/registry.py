"""Queries by name, each with its SQL twin where SQL can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLE[key] = sql
        return f

    return add


def rnd(c: Column | str, digits: int = 6) -> Column:
    """Rounded for comparison, without negative zeros."""
    return F.round(c, digits) + 0.0


# Shared SQL: constants, pixels of the tiles and of the price ramps, coefficients.
BASIS = "basis AS (SELECT i, j, CASE WHEN i = 0 THEN sqrt(0.125) ELSE 0.5 * cos(pi() * (2 * j + 1) * i / 16.0) END AS t FROM range(8) a(i), range(8) b(j))"
TILE_PX = "px AS (SELECT vec_id AS sample_id, 0 AS channel, 0 AS \"by\", 0 AS bx, (p - 1) // 8 AS y, (p - 1) % 8 AS x, CAST(embedding[p] AS DOUBLE) AS v FROM embeddings, range(1, 65) r(p))"
PRICE_PX = """raw AS (SELECT p_partkey // 1024 AS sample_id, p_partkey % 1024 AS pos, CAST(p_retailprice AS DOUBLE) AS v FROM part),
px AS (SELECT s.sample_id, 0 AS channel, p // 256 AS "by", p % 32 // 8 AS bx, p // 32 % 8 AS y, p % 8 AS x, coalesce(v, 0.0) AS v
       FROM (SELECT DISTINCT sample_id FROM raw) s CROSS JOIN range(1024) r(p) LEFT JOIN raw ON raw.sample_id = s.sample_id AND raw.pos = p)"""
ROWS_DCT = 'half AS (SELECT sample_id, channel, "by", bx, i, x, sum(t * v) AS v FROM px JOIN basis ON j = y GROUP BY ALL)'
COEF = ROWS_DCT + ', coef AS (SELECT sample_id, channel, "by", bx, h.i, b.i AS j, sum(t * v) AS c FROM half h JOIN basis b ON b.j = h.x GROUP BY ALL)'


def tiles_with(*ctes: str) -> str:
    return "WITH " + ", ".join([BASIS, TILE_PX, COEF, *ctes])


def prices_with(*ctes: str) -> str:
    return "WITH " + ", ".join([BASIS, PRICE_PX, COEF, *ctes])


def decoded(cond: str, name: str = "dec") -> str:
    """CTE of pixels rebuilt from the coefficients that meet the condition."""
    return f"""{name}_half AS (SELECT sample_id, channel, "by", bx, c.i, b.j AS x, sum(t * c.c) AS v FROM (SELECT * FROM coef WHERE {cond}) c JOIN basis b ON b.i = c.j GROUP BY ALL),
{name} AS (SELECT sample_id, channel, "by", bx, b.j AS y, h.x, sum(t * h.v) AS v FROM {name}_half h JOIN basis b ON b.i = h.i GROUP BY ALL)"""
