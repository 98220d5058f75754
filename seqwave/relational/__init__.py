"""Relational and scalar operations around the searches."""
