"""Host classification with link and content features, and smoothing over the host graph, on Spark DataFrames."""
