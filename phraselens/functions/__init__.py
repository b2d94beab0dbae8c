"""Functions of the phrase-mining engine."""
