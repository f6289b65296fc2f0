"""Registered queries: methods, workloads, measures and the relational surface."""
