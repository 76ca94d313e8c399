"""Streaming companions: bounded reordering, runs, windows, joins and monitors."""
