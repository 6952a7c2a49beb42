"""Containment, aggregation, filters, partitions and joins over features."""
