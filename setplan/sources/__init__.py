"""Readers, writers and the dataset families of the workloads."""
