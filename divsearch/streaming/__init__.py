"""Window vectors, running workload statistics and query streams."""
