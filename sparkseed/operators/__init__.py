"""Seed extraction, index, lookup, exact path, extension and whole alignments."""
