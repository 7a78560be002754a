"""Ranked-lexicon extraction over Spark DataFrames."""
