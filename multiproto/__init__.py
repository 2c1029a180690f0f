"""Multi-prototype clustering and the operators around it, on Spark DataFrames."""
