"""Part of edgestream: streaming."""
