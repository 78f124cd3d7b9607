"""Streams of rows: windows, drift, reservoirs, micro-batch synthesis."""
