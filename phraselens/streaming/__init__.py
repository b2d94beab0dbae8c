"""Streaming of the phrase-mining engine."""
