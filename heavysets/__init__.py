"""Mining item sets whose support and mean item weight are both high, on DataFrames."""
