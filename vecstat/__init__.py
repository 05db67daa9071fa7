"""Statistics inside the data engine: vectors, matrices, models and resampling over DataFrames."""
