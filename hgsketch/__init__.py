"""Linear sketches of graphs and hypergraphs that change by edge insertions and deletions, on Spark DataFrames."""
