"""Random walks on edge streams, built on Spark DataFrames."""
