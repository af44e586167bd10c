"""Part of edgestream: capture."""
