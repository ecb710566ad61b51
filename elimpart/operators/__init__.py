"""Orders, trees, cuts, translations, measures and baselines as operations on DataFrames."""
