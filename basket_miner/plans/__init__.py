"""Whole mining runs: miners, ledgers, workloads."""
