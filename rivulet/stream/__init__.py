"""Incremental saturation of micro-batches."""
