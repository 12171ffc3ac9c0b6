"""Structured Streaming forecaster."""
