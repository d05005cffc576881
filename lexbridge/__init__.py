"""lexbridge: translation mining from monolingual and comparable text, on Spark DataFrames."""
