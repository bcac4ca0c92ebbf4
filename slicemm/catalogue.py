"""All queries of the engine, with their SQL."""

from __future__ import annotations

from . import experiments, products
from .operators import extensions, relational
from .sources.io import read_table
from .streaming import queries as streams


def queries() -> dict:
    out = products.QUERIES | streams.QUERIES | extensions.QUERIES | experiments.QUERIES
    for name, (f, _) in relational.CATALOGUE.items():
        out[name] = lambda spark, sf_dir, f=f: f(spark, lambda t: read_table(spark, sf_dir, t))
    return out


def oracle_sql() -> dict[str, str]:
    return products.SQL | streams.SQL | extensions.SQL | experiments.SQL | {name: sql for name, (_, sql) in relational.CATALOGUE.items() if sql}
