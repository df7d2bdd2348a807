"""Distributed operators over segments, bitext, vocabularies and models."""
