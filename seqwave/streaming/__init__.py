"""Streams: windowed counts, a stateful indexer and standing queries."""
