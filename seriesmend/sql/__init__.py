"""SQL counterparts (DuckDB) of the registered queries."""
