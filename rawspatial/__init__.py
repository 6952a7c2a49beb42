"""Spatial analytics over raw text with DataFrames."""
