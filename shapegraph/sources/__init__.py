"""Readers, mappers to triples, layouts and writers."""
