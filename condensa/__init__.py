"""Workload compression on Spark: small weighted subsets of statement logs for workload-driven tasks."""
