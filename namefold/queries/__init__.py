"""All queries of the engine and the SQL that checks them."""

from namefold.queries import clusters, index, models, relational, streams, sweeps, workloads

MODULES = (workloads, index, models, clusters, sweeps, relational, streams)
QUERIES = {k: v for m in MODULES for k, v in m.QUERIES.items()}
ORACLES = {k: v for m in MODULES for k, v in m.ORACLES.items()}
