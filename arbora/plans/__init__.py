"""Round loops, dependency analysis, measures, workloads and the query catalogue."""
