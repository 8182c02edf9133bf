"""Event-rule mining over temporal graphs on Spark DataFrames."""
