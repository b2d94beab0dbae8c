"""Operators of the phrase-mining engine."""
