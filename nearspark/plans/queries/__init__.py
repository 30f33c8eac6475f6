"""The queries of the library, each beside the SQL that says the same, where SQL can."""

from . import documents, examples, relational, vectors

QUERIES: dict = {}
SQL: dict = {}
for _part in (examples, vectors, documents, relational):
    QUERIES |= _part.QUERIES
    SQL |= _part.SQL
