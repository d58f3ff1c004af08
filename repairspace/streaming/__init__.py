"""Streams over events and incremental deduplication of arriving records."""
