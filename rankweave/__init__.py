"""Order-pattern mining on replicated measurements, written for Spark DataFrames."""
