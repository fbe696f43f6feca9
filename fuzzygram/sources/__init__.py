"""String collections, query workloads, files."""
