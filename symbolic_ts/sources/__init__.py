"""Readers, writers and labelled series datasets."""
