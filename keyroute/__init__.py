"""Key-routed distributed sorting for Spark DataFrames, with the operators around it."""
