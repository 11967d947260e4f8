"""Corpus operators: an optional part that nothing else in the library imports."""
