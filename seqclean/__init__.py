"""Query-time cleansing of sequence data on Spark DataFrames."""
