"""Random graphs that any partition can generate on its own, uniform and recursive-matrix; draws are numbered, or made by the rows of a table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kcds.operators.graph import canonical_edges

#: Quadrant probabilities of the recursive matrix.
RMAT = (0.57, 0.19, 0.19, 0.05)


def _unit(*parts: Column) -> Column:
    """A uniform number from a hash, the same on every run and in SQL (see unit_sql)."""
    bits = F.conv(F.substring(F.md5(F.concat_ws(":", *[p.cast("string") for p in parts])), 1, 13), 16, 10)
    return bits.cast("long").cast("double") / F.lit(float(2**52))


def unit_sql(*parts: object) -> str:
    return "(('0x' || substr(md5(" + " || ':' || ".join(f"({p})::VARCHAR" for p in parts) + "), 1, 13))::BIGINT::DOUBLE / 4503599627370496)"


def er(spark: SparkSession, n: int, m: int, seed: int = 0) -> DataFrame:
    """About m distinct edges among n vertices: draws with repetition, loops and copies dropped."""
    return er_by_rows(spark.range(m), n, seed)


def er_by_rows(ids: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """One draw among n vertices for each row (id)."""
    draw = lambda side: F.floor(_unit(F.lit(seed), F.lit(side), F.col("id")) * n)
    return canonical_edges(ids.select(draw(0).alias("src"), draw(1).alias("dst")))


def er_sql(ids: str, n: str, seed: int = 0) -> str:
    """er_by_rows for DuckDB; ``ids`` is a query with column id, ``n`` an expression."""
    draw = lambda side: f"floor({unit_sql(seed, side, 'id')} * {n})::BIGINT"
    return f"SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM (SELECT {draw(0)} AS a, {draw(1)} AS b FROM ({ids})) WHERE a <> b"


def rmat(spark: SparkSession, scale: int, m: int, seed: int = 0, quadrants: tuple[float, float, float, float] = RMAT) -> DataFrame:
    """About m distinct edges among 2^scale vertices; each bit of both ends falls by the quadrant probabilities."""
    return rmat_by_rows(spark.range(m), scale, seed, quadrants)


def rmat_by_rows(ids: DataFrame, scale: int, seed: int = 0, quadrants: tuple[float, float, float, float] = RMAT) -> DataFrame:
    """One draw among 2^scale vertices for each row (id)."""
    a, b, c, _ = quadrants
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    for bit in range(scale):
        u = _unit(F.lit(seed), F.lit(bit), F.col("id"))
        src = src * 2 + F.when(u >= a + b, 1).otherwise(0)
        dst = dst * 2 + F.when(((u >= a) & (u < a + b)) | (u >= a + b + c), 1).otherwise(0)
    return canonical_edges(ids.select(src.alias("src"), dst.alias("dst")))


def rmat_sql(ids: str, scale: str, seed: int = 0, quadrants: tuple[float, float, float, float] = RMAT) -> str:
    """rmat_by_rows for DuckDB; a draw of fewer than 40 bits, ``scale`` an expression."""
    a, b, c, _ = quadrants
    bits = f"SELECT id, s, i, {unit_sql(seed, 'i', 'id')} AS u FROM (SELECT id, {scale} AS s FROM ({ids})), range(0, 40) r(i) WHERE i < s"
    ends = f"SELECT id, sum(CASE WHEN u >= {a + b!r}::DOUBLE THEN 1::BIGINT << (s - 1 - i)::INT ELSE 0 END)::BIGINT AS a, sum(CASE WHEN (u >= {a!r}::DOUBLE AND u < {a + b!r}::DOUBLE) OR u >= {a + b + c!r}::DOUBLE THEN 1::BIGINT << (s - 1 - i)::INT ELSE 0 END)::BIGINT AS b FROM ({bits}) GROUP BY id"
    return f"SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM ({ends}) WHERE a <> b"
