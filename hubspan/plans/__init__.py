"""Workloads, registered queries, their SQL, and the SQL surface."""
