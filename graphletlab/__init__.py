"""graphletlab: uniform sampling of connected induced subgraphs, and exact baselines, on Spark DataFrames."""
