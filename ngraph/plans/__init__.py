"""Queries, their SQL twins, and the experiment workloads."""
