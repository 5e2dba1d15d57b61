"""Query registry: one entry per method, with its DuckDB twin."""

QUERIES: dict = {}
ORACLE_SQL: dict = {}
#: Queries of QUERIES that take part of a table as their SQL does, over all of it.
WHOLE: dict = {}
WHOLE_SQL: dict = {}

from . import media, control, surround  # noqa: E402,F401,I001
