"""Dictionaries, automata, seam tables and column expressions."""
