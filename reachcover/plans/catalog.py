"""All queries of the library by name, and the SQL of those that SQL can express."""

from __future__ import annotations

from . import studies, surface

#: studies adds to the queries of methods.
QUERIES = studies.QUERIES | surface.QUERIES
SQL = studies.SQL | surface.SQL
