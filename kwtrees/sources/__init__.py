"""The inverted index as parquet, and table readers and writers."""
