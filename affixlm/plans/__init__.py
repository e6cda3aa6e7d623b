"""Queries, their SQL twins, and experiment workloads."""
