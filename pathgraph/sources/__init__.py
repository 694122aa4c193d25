"""Edge tables from files, SQL and the base tables; sinks."""
