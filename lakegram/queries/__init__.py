"""Driver queries by name, with DuckDB SQL."""
