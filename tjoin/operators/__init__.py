"""Temporal operators: transforms, binary joins, multi-way strategies, baselines, aggregates."""
