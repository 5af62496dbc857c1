"""Experiments as plans over datasets and methods."""
