"""Registered queries: methods, variants, baselines, measures and experiments on the given tables, with DuckDB twins."""
