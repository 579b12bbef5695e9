"""Detection of account rings in very large activity logs, on Spark DataFrames."""
