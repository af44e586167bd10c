"""Part of edgestream: sources."""
