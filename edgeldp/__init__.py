"""Private graph-metric estimation under edge local differential privacy, on Spark DataFrames."""
