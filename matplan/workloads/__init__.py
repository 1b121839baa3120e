"""The registered queries and their DuckDB twins."""

from . import algorithms, matrices, relational


def queries():
    return {**matrices.QUERIES, **algorithms.QUERIES, **relational.QUERIES}


def oracle_sql():
    return {**matrices.ORACLES, **algorithms.ORACLES, **relational.ORACLES}
