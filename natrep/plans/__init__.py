"""Whole dumps, experiment sweeps and the SQL surface."""
