"""Whole audits, workloads and their oracles."""
