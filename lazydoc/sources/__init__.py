"""Readers and writers of node tables."""
