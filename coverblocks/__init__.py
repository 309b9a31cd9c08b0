"""Plan and run blocking for Boolean entity-matching rules on Spark DataFrames."""
