"""attrloom: source alignment, ranked keyword views and feedback learning on Spark DataFrames."""
