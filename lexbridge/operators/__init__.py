"""Methods as functions from DataFrames to DataFrames; see the README's inventory."""
