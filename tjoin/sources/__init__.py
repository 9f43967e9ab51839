"""Readers, the test tables' interval-stamped forms, synthetic relations, sinks."""
