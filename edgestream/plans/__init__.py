"""Part of edgestream: plans."""
