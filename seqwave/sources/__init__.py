"""Readers, sequence adapters, chunks and writers."""
