"""Measures, bounds, detectors and views over traces as DataFrames."""
