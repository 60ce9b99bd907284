"""Streams: windows, joins, deduplication, and running measures of a placed stream."""
