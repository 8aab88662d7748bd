"""Tables, edge lists, workload graphs, sinks and saved state."""
