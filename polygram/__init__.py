"""N-gram analytics over large multilingual text collections, on Spark DataFrames."""
