"""Plans of the phrase-mining engine."""
