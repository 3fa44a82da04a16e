"""SQL functions registered from a compiled plan."""
