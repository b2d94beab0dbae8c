"""Sources of the phrase-mining engine."""
