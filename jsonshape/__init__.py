"""Ambiguity-aware JSON schema discovery on Spark."""
