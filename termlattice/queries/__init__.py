"""The registered queries and their SQL, one module for each family."""

from . import core, functions, relational, streams

QUERIES, ORACLES = {}, {}
for _family in (core, relational, functions, streams):
    QUERIES |= _family.QUERIES
    ORACLES |= _family.ORACLES
