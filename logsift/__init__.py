"""logsift: error-log preparation for failure prediction, on Spark DataFrames."""
