"""Geometry functions: column expressions, exact kernels, and what registers them for SQL."""
