"""All workload queries by name."""

from __future__ import annotations

from cubemix.operators import explore
from cubemix.operators.mixture import fit_mixture
from cubemix.plans import cube_queries, model_queries, operator_queries
from cubemix.plans.workloads import WORKLOADS


def flagship(spark, sf_dir):
    """A mixture of the conversation cube: which members each component selects."""
    cube = WORKLOADS["conv"].cube(spark, sf_dir)
    return explore.active_members(cube, fit_mixture(cube, 2, n_starts=4, init="random", max_iter=300))


def queries():
    assert cube_queries.QUERIES is model_queries.QUERIES is operator_queries.QUERIES
    return dict(cube_queries.QUERIES)


def oracle_sql():
    return dict(cube_queries.ORACLES)
