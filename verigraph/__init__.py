"""Graph cleaning from rules and validated truth, on Spark DataFrames."""
