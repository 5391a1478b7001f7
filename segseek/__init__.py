"""Locating page segments in web sites from a few browsed ones, on Spark."""
