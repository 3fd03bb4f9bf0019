"""Query registry: workloads with their oracles."""
