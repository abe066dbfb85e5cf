"""Named queries over the given tables and their SQL twins."""

from . import baselines, index, quality, relational, sampling, store, streams, surface

MODULES = (index, sampling, baselines, quality, relational, streams, store, surface)
QUERIES = {k: v for m in MODULES for k, v in m.QUERIES.items()}
ORACLE_SQL = {k: v for m in MODULES for k, v in m.ORACLE_SQL.items()}
