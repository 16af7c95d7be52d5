"""Every method, baseline, measure and operator as a query on the given tables, with its SQL."""

from bandsample.queries import core, surround


def queries():
    return {name: q for name, (q, _) in {**core.QUERIES, **surround.QUERIES}.items()}


def oracle_sql():
    return {name: sql for name, (_, sql) in {**core.QUERIES, **surround.QUERIES}.items() if sql}
