"""Workloads as named queries, their SQL twins, and the SQL front end."""
