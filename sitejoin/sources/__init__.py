"""Tables, sites, statistics, workloads and sinks."""
