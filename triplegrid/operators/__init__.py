"""Operators over triples, labels and boxes."""
