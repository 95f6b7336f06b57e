"""Stored histories of gridded vector fields on Spark."""
