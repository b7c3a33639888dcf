"""Concept similarity across ontologies, as DataFrames."""
