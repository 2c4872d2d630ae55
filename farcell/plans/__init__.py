"""Registered queries, their SQL, workloads and meters."""
