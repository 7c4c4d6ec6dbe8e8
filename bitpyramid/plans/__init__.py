"""Workloads, cost models, cut selection and plans."""
