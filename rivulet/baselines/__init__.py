"""Bulk saturation, which the incremental way is compared with."""
