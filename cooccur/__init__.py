"""Co-occurrence and event-distribution analytics on PySpark DataFrames."""
