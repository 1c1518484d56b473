"""Periods and node tables."""
