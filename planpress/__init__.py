"""planpress: compression plans for query results, written for Spark DataFrames."""
