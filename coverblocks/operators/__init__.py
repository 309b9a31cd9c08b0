"""Relational operators: joins on buckets, components, aggregates, windows."""
