"""Source statistics, source selection and their upkeep on Spark DataFrames."""
