"""Methods on DataFrames."""
