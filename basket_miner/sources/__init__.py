"""Readers and writers of basket records, and the synthetic basket generator."""
