"""Settings, registered queries and workloads."""
