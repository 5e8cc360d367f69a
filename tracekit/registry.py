"""Named queries over the given tables, and DuckDB SQL for those that SQL can express."""

from tracekit.plans.oracles import ORACLE_SQL
from tracekit.plans.queries import QUERIES

FLAGSHIP = "flagship_recover"
__all__ = ["FLAGSHIP", "ORACLE_SQL", "QUERIES"]
