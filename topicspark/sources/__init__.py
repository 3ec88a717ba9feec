"""Readers, corpora and sinks."""
