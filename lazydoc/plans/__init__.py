"""Patterns, signatures, automata, probes and their order: all on the driver, independent of data size."""
