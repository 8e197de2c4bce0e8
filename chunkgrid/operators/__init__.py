"""The grid, its baselines and their parts, over DataFrames."""
