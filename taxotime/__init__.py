"""Versioned class hierarchies and personalised, time-consistent retrieval on Spark."""
