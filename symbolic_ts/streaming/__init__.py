"""Structured Streaming: windows, words and scores online."""
