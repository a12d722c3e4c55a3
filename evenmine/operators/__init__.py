"""Mining, counting and weighting operators over basket DataFrames."""
