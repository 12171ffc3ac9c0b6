"""Readers and writers of readings, chunks and forecasts."""
