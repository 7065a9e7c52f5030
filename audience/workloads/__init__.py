"""The paper's tasks and the operators around them on the given tables, each with a DuckDB twin where SQL has one."""
