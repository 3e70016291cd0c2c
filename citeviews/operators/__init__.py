"""Citation operators and relational operators on DataFrames."""
