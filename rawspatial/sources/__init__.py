"""Readers of raw text: blocks cut anywhere, objects found at markers, and shared work folders."""
