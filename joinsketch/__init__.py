"""Join-size estimation from counted bottom-k sketches and pair grids, on Spark DataFrames."""
