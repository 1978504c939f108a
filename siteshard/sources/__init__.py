"""Versioned site stores and the Python data source."""
