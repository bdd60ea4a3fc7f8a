"""Tables, builders of uncertain vectors, deterministic workloads, and the page store."""
