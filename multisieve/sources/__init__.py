"""Pattern catalogs, rule files and generated workloads."""
