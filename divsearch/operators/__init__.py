"""Search methods and their cost counters over DataFrames."""
