"""Groups of objects that move together: discovery on Spark DataFrames."""
