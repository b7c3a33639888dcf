"""Adapters: from a source to the canonical tables."""
