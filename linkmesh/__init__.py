"""linkmesh: connectivity measurement over many datasets, on Spark DataFrames."""
