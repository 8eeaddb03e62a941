"""Mining, algebra, views and rules on DataFrames."""
