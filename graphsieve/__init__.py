"""Filter chains with authority-flow ranking over typed graphs, on Spark DataFrames."""
