"""Part of edgestream: operators."""
