"""Entity resolution by partitioning hypergraphs of mentions, on Spark DataFrames."""
