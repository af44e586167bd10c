"""Part of edgestream: mine."""
