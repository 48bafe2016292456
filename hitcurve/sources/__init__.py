"""Tables, workloads, files and sinks."""
