"""Rewrites, workloads, the relational surface and the SQL that checks them."""
