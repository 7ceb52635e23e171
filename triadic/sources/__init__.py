"""Tables, edge files, synthetic graphs, workload graphs and sinks."""
