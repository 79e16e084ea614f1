"""binflow: communication-reducing rank propagation and sparse products on Spark DataFrames."""
