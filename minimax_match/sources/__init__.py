"""Readers, writers and the experiments' instances."""
