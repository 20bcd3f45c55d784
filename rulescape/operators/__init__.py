"""Mining, regions, history, exploration and their baselines, as functions from DataFrames to DataFrames."""
