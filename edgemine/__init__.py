"""Frequent edge-disjoint subgraphs of one large labelled graph, on Spark DataFrames."""
