"""Evolving graphs: windows, joins, state and incremental layers over the event stream."""
