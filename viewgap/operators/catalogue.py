"""All operators with their SQL."""

from viewgap.operators import aggregates, relational, surface, values

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}
for _module in (relational, aggregates, values, surface):
    QUERIES |= _module.op.queries
    ORACLE_SQL |= _module.op.sql
