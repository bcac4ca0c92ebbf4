"""Synthetic sparsity patterns by a portable integer hash, so that any SQL engine can make the same matrix."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: fixed values: patterns and their parameters
GRID = {
    "uniform": (1, 5, 10, 20, 50, 75, 100),
    "random_row": (1, 5, 20, 50),
    "random_column": (1, 5, 20, 50),
    "diagonal": (5, 100, 500, 1000, 2000),
    "edge": (10, 50, 100, 1000, 2000),
    "square": (500, 1000, 2000, 3000),
    "triangular": (0, 1, 5, 10, 50),
    "gradual_row": (5, 20, 100),
    "gradual_column": (5, 20, 100),
    "block_16": (1, 5, 10, 50),
    "block_128": (1, 5, 10, 50),
}
LENGTHS, BASE = ("diagonal", "edge", "square"), 8000


def div(a: str, b: str, sql: str) -> str:
    return f"({a}) div ({b})" if sql == "spark" else f"({a}) // ({b})"


def hashed(x: str, sql: str) -> str:
    """0..65535 from a whole number below 2**32."""
    lcg = lambda e: f"((({e}) * 1103515245 + 12345) % 4294967296)"
    xor = lambda p, q: f"(({p}) ^ ({q}))" if sql == "spark" else f"xor({p}, {q})"
    fold = lambda e: xor(e, div(e, "65536", sql))
    return f"({div(lcg(fold(lcg(fold(lcg(x))))), '65536', sql)})"


def condition(pattern: str, p: int, n: int, seed: int, sql: str) -> str:
    """SQL predicate over i, j."""
    q = max(1, p * n // BASE) if pattern in LENGTHS else p
    hit = lambda key: f"{hashed(key, sql)} * 100 < {p} * 65536"
    cell = f"{n} * i + j + {seed}"
    if pattern in ("block_16", "block_128"):
        s = pattern.split("_")[1]
        return hit(f"{n} * ({div('i', s, sql)}) + ({div('j', s, sql)}) + {seed + 3000017}")
    return {
        "uniform": hit(cell),
        "random_row": hit(f"i + {seed + 1000003}"),
        "random_column": hit(f"j + {seed + 2000003}"),
        "diagonal": f"abs(i - j) < {q}",
        "edge": f"least(i, j, {n - 1} - i, {n - 1} - j) < {q}",
        "square": f"i < {q} and j < {q}",
        "triangular": f"j >= i or {hit(cell)}",
        "gradual_row": f"{hashed(cell, sql)} * 100 * {n - 1} < {p} * i * 65536",
        "gradual_column": f"{hashed(cell, sql)} * 100 * {n - 1} < {p} * j * 65536",
    }[pattern]


def value(n: int, seed: int, sql: str) -> str:
    return f"cast(1 + {hashed(f'{n} * i + j + {seed + 7}', sql)} % 9 as double)"


def pattern(spark: SparkSession, name: str, p: int, n: int, seed: int = 42, dtype: str = "double") -> DataFrame:
    """(row, col, v): a narrow scan of the cells; banded patterns make only the cells they have."""
    q = max(1, p * n // BASE)
    if name == "diagonal":
        cells = spark.range(n).selectExpr("id as i", f"explode(sequence(greatest(0L, id - {q - 1}), least({n - 1}L, id + {q - 1}))) as j")
    elif name == "square":
        cells = spark.range(min(q, n)).selectExpr("id as i", f"explode(sequence(0L, {min(q, n) - 1}L)) as j")
    else:
        cells = spark.range(n * n).selectExpr(f"id div {n} as i", f"id % {n} as j").where(condition(name, p, n, seed, "spark"))
    return cells.selectExpr("i as row", "j as col", f"cast({value(n, seed, 'spark')} as {dtype}) as v")


def pattern_sql(name: str, p: int, n: int, seed: int = 42) -> str:
    """The same cells in DuckDB."""
    cells = f"select id // {n} as i, id % {n} as j from range({n * n}) t(id)"
    return f'select i as "row", j as col, {value(n, seed, "duck")} as v from ({cells}) where {condition(name, p, n, seed, "duck")}'


def grid() -> list[tuple[str, int]]:
    return [(k, p) for k, ps in GRID.items() for p in ps]
