"""Scans, generated keys, sinks and a striped block source."""
