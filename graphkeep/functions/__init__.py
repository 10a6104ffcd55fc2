"""Regular expressions, automata, patterns, and functions for SQL."""
