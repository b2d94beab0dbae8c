"""Interesting-phrase mining over ad-hoc document sub-collections, on Spark DataFrames."""
