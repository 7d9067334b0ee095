"""Streams: windowed counts, and assignment of arriving items to clusters."""
