"""All named queries of the graph engine, gathered from the modules that define them."""

from __future__ import annotations

from latticegraph.plans import block_programs, catalog, model, ranking, relational, streams, workloads  # noqa: F401 - they fill the register

P, Q, R = 4, 3, 2


def flagship(spark, sf_dir):
    """Five rank steps on the customer-supplier graph in 4 slices, 3 strips and 2 dices; the top 20."""
    return ranking.flagship(spark, sf_dir, P, Q, R)


def queries():
    return dict(catalog.QUERIES)


def oracle_sql():
    return dict(catalog.ORACLES)
