"""View definitions, terms and the workloads built from them."""
