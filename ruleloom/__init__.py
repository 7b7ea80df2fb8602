"""ruleloom: recursive rules, context-sensitive analyses and decision diagrams on Spark DataFrames."""
