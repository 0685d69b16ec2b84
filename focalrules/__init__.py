"""Association rules that hold inside a data subset chosen at query time, on Spark DataFrames."""
