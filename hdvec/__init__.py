"""hdvec: similarity search, join and group-by over high-dimensional vectors, on PySpark DataFrames."""
