"""SQL functions, grouped aggregates and table functions of the engine."""
