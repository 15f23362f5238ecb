"""Series, samplers, pictures, caches and measures on DataFrames."""
