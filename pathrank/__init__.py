"""Simple-path centrality on Spark: random simple paths over graphs with split hubs."""
