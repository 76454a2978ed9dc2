"""haloframe: neighbourhood computations on multi-dimensional arrays, native to Spark DataFrames."""
