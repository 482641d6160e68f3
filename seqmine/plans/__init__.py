"""Workloads and the catalogue of registered queries."""
