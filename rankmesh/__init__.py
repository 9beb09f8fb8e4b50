"""Link ranking and ranked keyword search on Spark DataFrames."""
