"""Specification, planning and measures."""
