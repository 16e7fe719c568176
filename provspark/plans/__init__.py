"""The search chooser, workloads and the relational surface."""
