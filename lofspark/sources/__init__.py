"""Sources, sinks and workloads."""
