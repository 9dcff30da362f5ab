"""Readers, validation, sinks and workload fixtures."""
