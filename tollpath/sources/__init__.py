"""Graphs: generators, builders over the given tables, storage."""
